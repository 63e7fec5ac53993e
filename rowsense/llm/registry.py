"""Queries of this subpackage and of the pipeline. Those without an SQL twin are held against brute force by tests."""

from __future__ import annotations

from . import bpe, lmscore, mixing, quality, rules, sharding, simhash, tiff, urlfilter, warc


def pipeline(spark, sf_dir: str):
    """The whole pipeline over documents; edge cases as ``corpus_pipeline`` states them. It is imported here, as the driver may take it away."""
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict:
    return {
        "op1_quality_classifier": quality.op1_quality_classifier,
        "op2_temperature_mixing": mixing.op2_temperature_mixing,
        "op3_masked_pll": lmscore.op3_masked_pll,
        "op4_quality_rules": rules.op4_quality_rules,
        "op5_simhash_near_dedup": simhash.op5_simhash_near_dedup,
        "op6_url_filter": urlfilter.op6_url_filter,
        "op7_bpe": bpe.op7_bpe,
        "op8_warc": warc.op8_warc,
        "op9_tiff": tiff.op9_tiff,
        "op10_sharding": sharding.op10_sharding,
        "pipeline": pipeline,
    }


#: Base32 of the SHA-1: five hex digits make four characters.
_BASE32 = " || ".join(
    f"substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + (((('0x' || substr(h, {5 * k + 1}, 5))::bigint) >> {shift}) & 31)::int, 1)" for k in range(8) for shift in (15, 10, 5, 0)
)

OP8_SQL = f"""
with p as (select page_id, coalesce(html, '') as html, sha1(coalesce(html, '')) as h from pages),
f as (select h, min(page_id) as first_id from p group by h)
select page_id, cast(strlen(html) as bigint) as payload_bytes, {_BASE32} as payload_digest,
       case when first_id is null or page_id = first_id then 'response' else 'revisit' end as record_type,
       case when page_id <> first_id then first_id end as refers_to
from p join f using (h)
"""


def oracle_sql() -> dict[str, str]:
    return {"op8_warc": OP8_SQL}
