"""Row-wise text functions over Arrow batches, with whole texts and bounded memory."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_type

from ..common import bounded_batches


def append_columns(df: DataFrame, inputs: list[str], make: Callable[[], Callable[..., list[list]]], added: T.StructType) -> DataFrame:
    """df with more columns computed from the ``inputs`` columns, other columns untouched.

    ``make`` is called once in each task and gives the function; it takes one list for
    each input and returns one list for each added column. Batches hold a few hundred
    rows, so a task's memory does not depend on the size of its partition.
    """
    bounded_batches(df.sparkSession)
    schema = T.StructType([f for f in df.schema.fields if f.name not in set(added.names)] + added.fields)
    keep = [f.name for f in schema.fields if f.name not in set(added.names)]
    kinds = [to_arrow_type(f.dataType) for f in added.fields]
    names, new = list(inputs), added.names

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fn = make()
        for b in batches:
            cols = fn(*(b.column(b.schema.get_field_index(n)).to_pylist() for n in names))
            yield pa.RecordBatch.from_arrays(
                [b.column(b.schema.get_field_index(n)) for n in keep] + [pa.array(c, k) for c, k in zip(cols, kinds, strict=True)],
                names=keep + new,
            )

    return df.mapInArrow(run, schema)


def free_name(df: DataFrame, name: str) -> str:
    """``name``, made longer until no column of df has it (columns compare without case)."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def set_apart(docs: DataFrame, inputs: list[str]) -> tuple[DataFrame, Callable[[DataFrame], DataFrame]]:
    """docs with all columns but ``inputs`` under names that clash with none an operator adds, and the way back to docs' columns."""
    from pyspark.sql import functions as F

    names = {c: c if c in inputs else f"_own{i}_" for i, c in enumerate(docs.columns)}
    plain = docs.select(*[F.col(f"`{c}`").alias(n) for c, n in names.items()])
    return plain, lambda df: df.select(*[F.col(n).alias(c) for c, n in names.items()])


def held_out(doc_id) -> object:
    """Rows that no labelled sample may use: crc32 of the id as text, modulo 5, is 0 (null ids: not held out)."""
    from pyspark.sql import functions as F

    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0, F.lit(False))


def labelled_ids(labels: DataFrame, label: str, per_class: int) -> DataFrame:
    """A bounded sample of labelled ids, at most ``per_class`` for each of the classes 0 and 1.

    Ids that are null, held out or labelled both ways are no part of it. The sample is the
    first ids by hash, so it is the same on every run and for every partitioning.
    """
    from pyspark.sql import functions as F

    one = (
        labels.where(F.col("doc_id").isNotNull() & F.col(label).isin(0, 1) & ~held_out(F.col("doc_id")))
        .groupBy("doc_id").agg(F.min(label).alias("__y"), F.max(label).alias("__y2")).where("__y = __y2").select("doc_id", "__y")
    )
    parts = [one.where(F.col("__y") == k).orderBy(F.xxhash64("doc_id"), "doc_id").limit(per_class) for k in (0, 1)]
    return parts[0].unionByName(parts[1])
