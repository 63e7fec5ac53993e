"""Each operator against a plain version on small tables, with nulls, empty and long texts, ties and repeats."""

import base64
import collections
import hashlib
import io
import math
import re
import zlib

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from rowsense.llm import bpe, lmscore, mixing, quality, registry, rules, sharding, simhash, tiff, urlfilter, warc

WORD = re.compile(r"[^\x20\x09-\x0D]+")
TEXTS = [
    None, "", "   \n\t", "one", "Hello World the cat sat on the mat and the dog", "hello WORLD the cat sat on the mat and the dog", "a a a a a a a a", "x # $ % & | < > *", "line\nline\n \nline\nother",
    "é ß 漢字 🙂 naïve space", "word " * 5000, "<|endoftext|> mid <|endoftext|>", "Ünï\x0b\x0c\x85  tail", *[f"the quick brown fox number {i} jumps over the lazy dog again and again" for i in range(12)],
]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i if i != 7 else None, t, "en", None if i == 3 else f"src{i % 3}", len(t or ""), "own") for i, t in enumerate(TEXTS)]
    rows += [rows[4], rows[4]]  # repeated rows
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, score string").repartition(3)


@pytest.fixture(scope="module")
def sf_small(spark, docs, tmp_path_factory):
    """A table folder made of the edge cases, and one without rows."""
    out = {}
    labels = spark.createDataFrame([(i, i % 2, 0) for i in range(len(TEXTS))], "doc_id long, quality int, toxic int")
    pages = spark.createDataFrame([(i, u, h) for i, (u, h) in enumerate([(None, None), ("no scheme", ""), ("http://A.Example.NET/en/1?x=1#y", "<p>a</p>"), ("https://example.com/de/", "<p>a</p>"), ("http://b.org/fr/", "z"), ("http://netx/", "z"), ("http://x.net", "漢")])] + [(2, "http://A.Example.NET/en/1?x=1#y", "<p>a</p>")], "page_id long, url string, html string")
    for name, keep in (("full", True), ("none", False)):
        root = str(tmp_path_factory.mktemp(name))
        for t, df in (("documents", docs), ("labels", labels), ("pages", pages)):
            (df if keep else df.limit(0)).write.parquet(f"{root}/{t}.parquet")
        out[name] = root
    return out


@pytest.mark.parametrize("name", list(registry.queries()))
def test_edge_tables(spark, sf_small, name):
    q = registry.queries()[name]
    n = {"op6": 8, "op8": 8}.get(name.split("_")[0], len(TEXTS) + 2)
    got = q(spark, sf_small["full"]).count()
    assert got == n or name in ("pipeline",) or (name.startswith("op2") and got >= n)
    assert q(spark, sf_small["none"]).count() == 0


def brute_rules(text):
    t = text or ""
    ws = WORD.findall(t)
    wins = collections.Counter(zip(ws, ws[1:], ws[2:]))
    cover = {j for i in range(len(ws) - 2) if wins[tuple(ws[i : i + 3])] > 1 for j in (i, i + 1, i + 2)}
    seen, dup = set(), 0
    for line in t.split("\n"):
        if WORD.search(line):
            dup += line in seen
            seen.add(line)
    return len(ws), sum(map(len, ws)), sum(c in "#*$%&|<>" for c in t), dup, len(cover)


def test_op4_statistics(spark, sf):
    texts = TEXTS + [r[0] for r in spark.read.parquet(f"{sf}/documents.parquet").select("text").collect()]
    for t in texts:
        assert rules.text_stats(t)[:5] == brute_rules(t)


def test_op4_base_and_labels(spark):
    d = "/root/testdata/sf0.01"
    out = rules.op4_quality_rules(spark, d).join(spark.read.parquet(f"{d}/labels.parquet"), "doc_id")
    rows = out.where(~F.col("base_failed")).select("quality", "kept").collect()
    assert np.mean([bool(q) == k for q, k in rows]) > 0.97
    assert out.where("base_failed and kept").count() == 0


def test_op1_held_out(spark):
    d = "/root/testdata/sf0.01"
    out = quality.op1_quality_classifier(spark, d).join(spark.read.parquet(f"{d}/labels.parquet"), "doc_id").where("held_out").collect()
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) for r in out)
    assert np.mean([r["predicted"] == r["quality"] for r in out]) > 0.93
    assert all(0 <= r["score"] <= 1 for r in out)


def brute_fingerprint(text):
    ws = re.sub("[A-Z]", lambda m: m[0].lower(), text or "")
    ws = WORD.findall(ws)
    if not ws:
        return 0
    sh = [" ".join(ws[i : i + 4]) for i in range(max(1, len(ws) - 3))]
    hs = [xxhash.xxh64_intdigest(s.encode(), seed=42) for s in sh]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


class Forest:
    """Union-find."""

    def __init__(self, n):
        self.up = list(range(n))

    def find(self, i):
        while self.up[i] != i:
            i = self.up[i]
        return i

    def join(self, i, j):
        i, j = self.find(i), self.find(j)
        self.up[max(i, j)] = min(i, j)


def test_op5(spark, sf_small, sf):
    for d in (sf_small["full"], sf):
        out = simhash.op5_simhash_near_dedup(spark, d).collect()
        texts = collections.defaultdict(list)
        for r in spark.read.parquet(f"{d}/documents.parquet").select("doc_id", "text").collect():
            texts[r[0]].append(brute_fingerprint(r[1]))
        ids = [(r["doc_id"], int(r["fingerprint"], 16)) for r in out]
        assert sorted((str(a), b) for a, b in ids) == sorted((str(k), f) for k, fs in texts.items() for f in fs)
        forest = Forest(len(ids))
        for i in range(len(ids)):
            for j in range(i):
                if (ids[i][1] ^ ids[j][1]).bit_count() <= 4:
                    forest.join(i, j)
        low = {}
        for i, (k, _) in enumerate(ids):
            r = forest.find(i)
            low[r] = min(x for x in (low.get(r), k) if x is not None) if (low.get(r) is not None or k is not None) else None
        assert [r["component_id"] for r in out] == [low[forest.find(i)] for i in range(len(ids))]


def test_op5_chunks_and_schemes(spark):
    """Any number of blocks, and buckets larger than a chunk, find the same components."""
    rng = np.random.default_rng(3)
    base = rng.integers(0, 2**63, 40)
    fps = np.unique([int(b) ^ sum(1 << int(k) for k in rng.choice(64, rng.integers(0, 4), replace=False)) for b in base for _ in range(15)]).astype(np.uint64).view(np.int64)
    nodes = spark.createDataFrame([(int(x), int(x)) for x in fps], "__id long, __f0 long")
    from rowsense.llm.components import components

    want = Forest(len(fps))
    for i, j in simhash.bucket_links(fps):
        want.join(i, j)
    count = len({want.find(i) for i in range(len(fps)) if sum(want.find(j) == want.find(i) for j in range(len(fps))) > 1})
    old = simhash.CHUNK
    for chunk, n in ((old, 10), (3, 10), (4, 10**6)):
        simhash.CHUNK = chunk
        found = components(simhash.near_links(nodes, [(m,) for m in simhash.scheme(n)], simhash.DISTANCE)).select("root").distinct().count()
        assert found == count
    simhash.CHUNK = old
    assert len(simhash.scheme(100)) == 5 and len(simhash.scheme(10**6)) > 15


def shingle_set(text, words=5):
    ws = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    return {" ".join(ws[i : i + words]) for i in range(max(1, len(ws) - words + 1))} if ws else set()


def near_classes(texts, least=0.8):
    """Class number of each text by all pairs of sets of shingles."""
    sets, forest = [shingle_set(t) for t in texts], Forest(len(texts))
    for i, a in enumerate(sets):
        for j in range(i):
            b = sets[j]
            if len(a & b) >= least * len(a | b):
                forest.join(i, j)
    return [forest.find(i) for i in range(len(texts))]


@pytest.mark.parametrize("chunk", [2048, 40])
def test_near_duplicates_against_all_pairs(spark, chunk, monkeypatch):
    """Classes of planted near copies and of edge cases; a crowd of copies in one bucket, also cut into chunks."""
    rng = np.random.default_rng(11)
    base = [r[0] for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").where("length(text) > 600").orderBy("doc_id").limit(130).select("text").collect()]
    texts = list(TEXTS) + base
    for i, t in enumerate(base[:60]):
        ws = t.split()
        for k in range(40 if i == 0 else 2):  # one text with many near copies
            out = list(ws)
            for at in rng.choice(len(ws), max(1, int(len(ws) * rng.choice([0.002, 0.008, 0.015, 0.03]))), replace=False):
                out[at] = f"edit{i}x{k}x{at}"
            texts.append(" ".join(out))
    monkeypatch.setattr(simhash, "CHUNK", chunk)
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(5)
    got = {r["doc_id"]: r["__root"] for r in simhash.near_duplicates(docs).collect()}
    want = near_classes(texts)
    links = [(i, j) for i in range(len(texts)) for j in [want[i]] if i != j]
    assert sum(got[i] == got[j] for i, j in links) >= 0.97 * len(links) > 60
    assert len({(got[i], want[i]) for i in got}) == len(set(got.values()))  # never joins what is not similar


def test_near_duplicate_stage(spark, docs):
    """One row of each class, that with the smallest id; null ids, repeated rows and extra columns with clashing names."""
    clash = docs.withColumn("__row", F.lit(1)).withColumn("__id", F.lit("x")).withColumn("__ROOT", F.lit(2.0))
    out = simhash.stage(spark, clash, "")
    assert out.columns == clash.columns
    rows, kept = [tuple(r[:2]) for r in docs.collect()], [tuple(r[:2]) for r in out.collect()]
    cls, best = near_classes([t for _, t in rows]), {}
    for (k, t), c in zip(rows, cls):
        best[c] = min(best.get(c, (True, 0)), (k is None, k or 0))
    assert sorted((k is None, k or 0) for k, _ in kept) == sorted(best.values())


def test_wide_scheme_recall():
    """Pairs at the least similarity meet in a key as often as promised."""
    rng = np.random.default_rng(4)
    keys = simhash.wide_scheme(200_000, 0.8)
    met = []
    for i in range(150):
        ws = [f"w{x}" for x in rng.integers(0, 10**9, 400)]
        out = list(ws)
        for at in rng.choice(380, 9, replace=False):
            out[at] = f"e{at}x{i}"
        a, b = (shingle_set(" ".join(x)) for x in (ws, out))
        if len(a & b) >= 0.8 * len(a | b):
            x, y = (np.array(simhash.sketch(" ".join(t))[1 : 1 + simhash.PLANES]).view(np.uint64) for t in (ws, out))
            met.append(any(all((int(p) ^ int(q)) & m == 0 for p, q, m in zip(x, y, k)) for k in keys))
    assert len(met) > 40 and np.mean(met) >= 0.9


def test_op7(spark, sf, sf_small):
    from tokenizers import Tokenizer

    tk = Tokenizer.from_file(bpe.default_path())
    for d in (sf, sf_small["full"]):
        want = []
        for r in spark.read.parquet(f"{d}/documents.parquet").select("doc_id", "text").collect():
            ids = tk.encode(r[1] or "", add_special_tokens=False).ids
            back = tk.decode(ids, skip_special_tokens=False)
            want.append((r[0], len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(back.encode()).hexdigest()))
        assert sorted(map(str, want)) == sorted(str(tuple(r)) for r in bpe.op7_bpe(spark, d).collect())


def test_op7_settled_characters():
    from tokenizers import Tokenizer

    pre, c = Tokenizer.from_file(bpe.default_path()).pre_tokenizer, bpe.Codec(bpe.default_path())
    for k in range(0x10000):
        if not 0xD800 <= k < 0xE000 and not bpe.SETTLED.search(chr(k)):
            x = f"a{chr(k)}b {chr(k)}1"
            assert [x[i:j] for _, (i, j) in pre.pre_tokenize_str(x)] == c.pattern.findall(x)


def test_op8(spark, sf_small):
    pages = spark.read.parquet(f"{sf_small['full']}/pages.parquet").collect()
    first = {}
    for r in pages:
        p = (r["html"] or "").encode()
        first[p] = min(first.get(p, 10**9), r["page_id"])
    want = []
    for r in pages:
        p = (r["html"] or "").encode()
        ref = first[p] if first[p] != r["page_id"] else None
        want.append((r["page_id"], len(p), base64.b32encode(hashlib.sha1(p).digest()).decode(), "revisit" if ref is not None else "response", ref))
    assert sorted(map(str, want)) == sorted(str(tuple(r)) for r in warc.op8_warc(spark, sf_small["full"]).collect())


def test_op8_faults():
    import zstandard

    good = warc.build_record(1, "http://x/", b"payload", None)
    assert warc.parse_record(good)["payload"] == b"payload"
    for bad in (good[:-1], good.replace(b"payload\r\n\r\n", b"paylord\r\n\r\n"), b"WARC/9" + good[6:], good.replace(b"Content-Length: 9", b"Content-Length: x")):
        if bad != good:
            with pytest.raises(ValueError):
                warc.parse_record(bad)
    d = warc.train_dictionary([warc.build_record(i, "u", bytes(f"<p>{i * 7919} text {i}</p>" * 9, "utf-8"), None) for i in range(400)])
    pack = zstandard.ZstdCompressor(dict_data=zstandard.ZstdCompressionDict(d)) if d else zstandard.ZstdCompressor()
    body = warc.dictionary_frame(d) + pack.compress(good) + pack.compress(good)
    assert list(warc.read_frames(io.BytesIO(body))) == [good, good]
    packed = warc.dictionary_frame(zstandard.compress(d)) + pack.compress(good)
    assert list(warc.read_frames(io.BytesIO(packed))) == [good]
    with pytest.raises(ValueError):
        list(warc.read_frames(io.BytesIO(body[:-3])))
    assert list(warc.read_frames(io.BytesIO(b""))) == []


@pytest.mark.parametrize("compression", [tiff.PLAIN, tiff.PACKBITS, tiff.LZW, tiff.DEFLATE])
@pytest.mark.parametrize("predictor", [1, 2])
@pytest.mark.parametrize("tile", [None, (64, 32)])
@pytest.mark.parametrize("order", ["<", ">"])
def test_op9_round_trip(compression, predictor, tile, order):
    rng = np.random.default_rng(2)
    pages = [rng.integers(0, 4, (70, 100)).astype(np.uint8) * 60, np.full((33, 65), 7, np.uint8), rng.integers(0, 65536, (40, 50)).astype(np.uint16)]
    got = list(tiff.decode(tiff.encode(pages, compression=compression, predictor=predictor, tile=tile, order=order, rows_per_strip=16)))
    assert [p.error for p in got] == [None] * 3
    assert all((p.samples == q).all() for p, q in zip(got, pages))


def test_op9_long_codes_and_faults():
    raw = np.random.default_rng(1).integers(0, 256, 60_000).astype(np.uint8).tobytes() + b"ab" * 9000
    assert tiff.lzw_decode(tiff.lzw_encode(raw)) == raw
    assert tiff.unpack_bits(tiff.pack_bits(raw)) == raw
    media = tiff.store_text("text " * 300)
    assert list(tiff.decode(None))[0].error and list(tiff.decode(b"II*\0"))[0].error
    assert any(p.error for p in tiff.decode(media[: len(media) // 2]))
    for t in TEXTS:
        payload, _ = tiff.read_text(tiff.store_text(t))
        n = len((t or "").encode())
        assert payload == (t or "").encode() + b"\xff" * (max(576, math.ceil(n / 576) * 576) - n)


def test_op9_query_against_plain(spark, sf_small, sf):
    """Every column of the query by plain code; equal texts give equal values, and every layout occurs."""
    kinds = set()
    for d in (sf_small["full"], sf):
        texts = collections.defaultdict(list)
        for r in spark.read.parquet(f"{d}/documents.parquet").select("doc_id", "text").collect():
            texts[r[0]].append(r[1] or "")
        by_payload = {}
        for r in tiff.op9_tiff(spark, d).collect():
            raw = next(t.encode() for t in texts[r["doc_id"]])
            full = raw + b"\xff" * (-len(raw) % 576 or (0 if raw else 576))
            media = tiff.store_text(raw.decode(), **tiff.mixed_layout(full))
            kinds.add(zlib.crc32(full) % len(tiff.LAYOUTS))
            want = (len(raw), len(full), hashlib.sha256(full).hexdigest(), zlib.crc32(full[-32:]), len(media), hashlib.sha256(media).hexdigest())
            assert tuple(r[k] for k in ("n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256")) == want
            assert by_payload.setdefault(want[2], r["feature"]) == r["feature"]
            assert b"".join(p.samples.tobytes() for p in tiff.decode(media)) == full
    assert len(kinds) == len(tiff.LAYOUTS)


def test_op10_against_plain(spark, sf):
    """Sizes, checksums and the law of every row by plain code."""
    rows = {r[0]: (r[1] or "").encode() for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()}
    out = sharding.op10_sharding(spark, sf).collect()
    assert sorted(r["doc_id"] for r in out) == sorted(rows)
    assert all((r["size"], r["text_crc32"]) == (len(rows[r["doc_id"]]) + 16, zlib.crc32(rows[r["doc_id"]])) for r in out)
    for s in range(40):
        assert sorted(r["slot"] for r in out if r["shard"] == s) == list(range(sum(r["shard"] == s for r in out)))


def test_op9_pages(spark):
    df = spark.createDataFrame([(1, bytearray(tiff.encode([np.ones((3, 4), np.uint8), np.zeros((2, 2), np.uint8)]))), (2, None)], "id long, media binary")
    rows = tiff.read_pages(df).orderBy("id", "page_number").collect()
    assert [(r["id"], r["page_number"], r["page_width"], r["page_height"], r["page_error"] is None) for r in rows] == [(1, 0, 4, 3, True), (1, 1, 2, 2, True), (2, 0, 0, 0, False)]


def test_op10(spark, sf_small):
    for d in (sf_small["full"], "/root/testdata/sf0.01"):
        rows = sharding.op10_sharding(spark, d).collect()
        by, size = collections.defaultdict(list), collections.Counter()
        for r in rows:
            by[r["shard"]].append(r["slot"])
            size[r["shard"]] += r["size"]
        assert all(sorted(v) == list(range(len(v))) for v in by.values())
        if len(rows) > 500:
            assert len(by) == 40 and max(size.values()) - min(size.values()) < 0.05 * np.mean(list(size.values()))


def test_op10_rebalance():
    w = [int(x) for x in np.random.default_rng(5).integers(1, 1000, 512)]
    first = sharding.first_map(w, 8)
    grown = sharding.rebalance(first, w, 9)
    moved = [i for i in range(512) if first[i] != grown[i]]
    load = collections.Counter()
    for i, s in enumerate(grown):
        load[s] += w[i]
    assert len(load) == 9 and max(load.values()) < 1.03 * sum(w) / 9 and sum(w[i] for i in moved) < 0.15 * sum(w)
    assert set(sharding.rebalance(first, w, 7)) == set(range(7))
    assert sharding.rebalance(first, w, 8) == first


def test_op6_rules(spark, sf_small):
    got = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in urlfilter.op6_url_filter(spark, sf_small["full"]).collect()}
    assert got[0][:3] == ("", "", None) and got[1][:3] == ("", "", None)
    assert got[2] == ("a.example.net", "/en/1", "example.net/en/", "allow")
    assert got[3] == ("example.com", "/de/", "example.com/de/", "block")
    assert got[4] == ("b.org", "/fr/", "org/fr/", "allow")
    assert got[5][2] is None and got[6][:3] == ("x.net", "", None)


def test_op6_learns(spark):
    rows = [(f"http://{'a-b-c-' * (i % 2)}site{i}.example.com/p/{i}", i % 2) for i in range(200)]
    model = urlfilter.fit(spark.createDataFrame(rows, "url string, label int"), trees=3)
    out = urlfilter.judge(spark.createDataFrame(rows, "url string, label int"), model, [("allow", "zz/")]).collect()
    assert np.mean([(r["__verdict"] == "block") == bool(r["label"]) for r in out]) > 0.95


def plain_trees(model, row):
    """Margin of one row of features by walking the trees."""
    out = model.base
    for t in model.trees:
        at = ()
        while not isinstance(t[at], float):
            name, cut = t[at]
            at = (*at, 0 if row[f"__f_{name}"] <= cut else 1)
        out += t[at]
    return out


def test_op6_new_hosts(spark):
    """Hosts with unwanted words are blocked where training never saw them, and by walking the trees; others are allowed."""
    pages = spark.read.parquet("/root/testdata/sf0.1/pages.parquet").select("page_id", "url")
    host = urlfilter.parts(F.col("url"))[0]
    for k in range(3):
        part = F.crc32(host.cast("binary")) % 3 == k
        model = urlfilter.fit(urlfilter.word_labels(pages.where(~part)))
        rest = pages.where(part & ~urlfilter.rule_of(*urlfilter.parts(F.col("url"))).isNotNull())
        got = urlfilter.judge(rest, model, []).join(urlfilter.word_labels(rest).distinct(), "url").collect()
        right = [(r["__verdict"] == "block") == bool(r["label"]) for r in got]
        assert len(right) > 100 and np.mean(right) > 0.97
    h, p = urlfilter.parts(F.col("url"))
    feats = model.with_rate(urlfilter.features(pages.select("url", h.alias("__host"), p.alias("__path")))).distinct()
    want = {r["url"]: 1 / (1 + math.exp(-plain_trees(model, r))) for r in feats.collect()}
    assert all(r["__p_block"] == pytest.approx(want[r["url"]]) for r in urlfilter.judge(pages, model, []).collect())


def test_clashing_names(spark, docs):
    """Columns of the caller's that are named like an operator's own come through stages as they are, and are replaced in operators."""
    pages = spark.createDataFrame([("http://a.org/x", 5, 6)], "url string, __host int, `a.b` int").withColumn("__Path", F.lit(1))
    out = urlfilter.judge(pages, urlfilter.fit(pages.select("url", F.lit(1).alias("label"))))
    assert out.select("__host", "`a.b`").first()[:] == ("a.org", 6)
    clash = docs.select("*", *[F.lit(i).alias(n) for i, n in enumerate(["__score", "__kept", "__epoch", "__uid", "__s_n_words", "a.b", "__row"])])
    assert mixing.mix(clash).count() >= docs.count()
    d = "/root/testdata/sf0.001"
    base = spark.read.parquet(f"{d}/documents.parquet").select("*", *[F.lit(i).alias(n) for i, n in enumerate(["__score", "__kept", "__epoch", "__s_n_words", "a.b", "__row"])])
    for stage in (rules.stage, quality.stage, simhash.stage, mixing.stage):
        out = stage(spark, base, d)
        assert out.columns == base.columns and out.count()
        assert {r[-6:] for r in map(tuple, out.collect())} == {(0, 1, 2, 3, 4, 5)}


def test_long_text(spark, tmp_path):
    """A text of two megabytes goes through every operator on texts whole."""
    rng = np.random.default_rng(2)
    long = " ".join(f"w{x}" + ("\n" if x % 11 == 0 else "") for x in rng.integers(0, 3000, 380_000))
    d = str(tmp_path)
    spark.createDataFrame([(1, long, "en", "s", len(long)), (2, "short text", "en", "s", 10), (5, long + " end", "en", "s", 1)], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame([(1, 1, 0), (2, 0, 0)], "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    q = registry.queries()
    got = {n.split("_")[0]: {r["doc_id"]: r for r in q[n](spark, d).collect()} for n in q if n != "pipeline" and n.split("_")[0] not in ("op6", "op8")}
    assert len(long) > 2_000_000 and 0 <= got["op1"][1]["score"] <= 1 and got["op2"][1] and got["op3"][1]["n_tokens"] == 380_000
    r = got["op4"][1]
    assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) == brute_rules(long)
    assert int(got["op5"][1]["fingerprint"], 16) == brute_fingerprint(long) and got["op5"][5]["component_id"] == 1
    assert got["op7"][1]["decoded_sha256"] == hashlib.sha256(long.encode()).hexdigest()
    n = len(long.encode())
    assert got["op9"][1]["n_bytes"] == n and got["op9"][1]["payload_sha256"] == hashlib.sha256(long.encode() + b"\xff" * (-n % 576)).hexdigest()
    assert got["op10"][1]["size"] == n + 16
    assert simhash.stage(spark, spark.read.parquet(f"{d}/documents.parquet"), d).select("doc_id").orderBy("doc_id").collect() == [(1,), (2,)]


def test_op2_weights():
    tokens = {"a": 1000, "b": 100, "c": 10}
    w = mixing.weights(tokens, mixing.find_alpha(tokens, min_entropy=1.0))
    assert abs(mixing.entropy(w) - 1.0) < 1e-6 and abs(sum(w.values()) - 1) < 1e-12
    a = mixing.find_alpha(tokens, max_repeats=3.0)
    assert max(mixing.repeats(tokens, mixing.weights(tokens, a), None).values()) == pytest.approx(3.0)
    assert min(mixing.repeats(tokens, mixing.weights(tokens, a), None).values()) == pytest.approx(1.0)


def test_op2_shows_all_within_quota(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    tok = {(r[0], r[1]): r[2] for r in docs.select("source", "doc_id", mixing.n_tokens()).collect()}
    src = collections.Counter()
    for (s, _), n in tok.items():
        src[s] += n
    out = mixing.mix(docs, block=4).select("source", "doc_id", "__epoch").collect()
    assert {r[1] for r in out} == {d for _, d in tok}
    want = mixing.repeats(dict(src), mixing.weights(dict(src), mixing.find_alpha(dict(src), max_repeats=mixing.REPEAT_LIMIT)), None)
    got = collections.Counter()
    for s, d, _ in out:
        got[s] += tok[(s, d)]
    biggest = {s: max(n for (t, _), n in tok.items() if t == s) for s in src}
    assert all(0 <= got[s] - want[s] * src[s] + 1 and got[s] - want[s] * src[s] <= biggest[s] for s in src)
    assert len(out) == len({tuple(r) for r in out})


def plain_network(net, vocab, ids):
    """Log-probability of each token by the network, one token at a time."""
    e, s, b, cw, cb, ww, wb = (p.astype(float) for p in net.par)
    out = []
    for i, y in enumerate(ids):
        near = [ids[j] if 0 <= j < len(ids) else 0 for j in (i - 3, i - 2, i - 1, i + 1, i + 2, i + 3)]
        h = np.tanh(b + sum(e[x] * s[p] for p, x in enumerate(near)))
        z = h @ cw + cb
        k = int(vocab.kind[y])
        got = z[k] - np.log(np.exp(z).sum())
        same = np.flatnonzero(vocab.kind == k)
        if len(same) > 1:
            w = ww[same] @ h + wb[same]
            got += w[list(same).index(y)] - np.log(np.exp(w).sum())
        out.append(got)
    return out


def plain_scores(docs, vocab, counts, net):
    """(id, tokens, score) of every row: words outside the head by counts of the other texts."""
    rows = [(r["doc_id"], r["text"], lmscore.words_of(r["text"])) for r in docs.collect()]
    num, own, den, windows = collections.Counter(), collections.Counter(), collections.Counter(), []
    for k, t, ws in rows:
        e = [0, *vocab.kind[vocab.of(ws)].tolist(), 0]
        windows.append([(e[i], w, e[i + 1], e[i + 2]) for i, w in enumerate(ws)])
        for l, w, c, r in windows[-1]:
            for a, b in ((l, r), (l, None), (None, r), (None, None)):
                num[a, w, b] += 1
                own[k, t, a, w, b] += 1
                den[a, c, b] += 1
    assert {(l, r, c): n for (l, c, r), n in den.items() if l is not None and r is not None} == {(int(l), int(r), int(c)): int(counts[l, r, c]) for l, r, c in zip(*np.nonzero(counts))}
    out = []
    for (k, t, ws), wins in zip(rows, windows):
        ids = vocab.of(ws).tolist()
        s = sum(plain_network(net, vocab, ids))
        for i, (l, w, c, r) in zip(ids, wins):
            if i <= lmscore.TAIL:
                share = [(num[a, w, b] - own[k, t, a, w, b]) / den[a, c, b] for a, b in ((l, r), (l, None), (None, r), (None, None))]
                s += math.log(sum(m * x for m, x in zip(lmscore.MIX, [*share, 1 / (den[None, c, None] + 1)])))
        out.append((str(k), len(ws), s))
    return sorted(out)


def test_op3_against_plain(spark, sf_small, sf, monkeypatch):
    """Counts, the network's part and the words' part of every row, by plain loops over the corpus."""
    found, learn = [], lmscore.learn
    monkeypatch.setattr(lmscore, "learn", lambda d, **k: found.append(learn(d, **k)) or found[-1])
    monkeypatch.setattr(lmscore, "HEAD", 300)
    for d in (sf_small["full"], sf):
        got = sorted((str(r["doc_id"]), r["n_tokens"], r["pll"]) for r in lmscore.op3_masked_pll(spark, d).collect())
        want = plain_scores(spark.read.parquet(f"{d}/documents.parquet"), *found[-1][:3])
        assert len(got) == len(want)
        for g, w in zip(got, want):
            assert g[:2] == w[:2] and g[2] == pytest.approx(w[2], rel=1e-4, abs=0.02)


def test_op3_buckets(spark, sf, monkeypatch):
    """The number of buckets and the tokens passed at once change no score."""
    one = sorted(map(tuple, lmscore.op3_masked_pll(spark, sf).collect()))
    monkeypatch.setattr(lmscore, "BUCKET", 5000)
    many = sorted(map(tuple, lmscore.op3_masked_pll(spark, sf).collect()))
    assert [(a[:2], pytest.approx(a[2], abs=1e-3)) for a in one] == [(b[:2], b[2]) for b in many]


def test_op3_gradient():
    """Gradients against differences of the loss."""
    rng = np.random.default_rng(1)
    vocab = lmscore.Vocabulary([(b"w%d" % i, 50 - i) for i in range(40)])
    net = lmscore.Network.fresh(vocab, np.ones(lmscore.KINDS), width=4)
    net.par = [p.astype(float) + rng.normal(0, 0.2, p.shape) for p in net.par]
    ids = rng.integers(1, len(vocab.kind), 60)
    flat, at, _ = lmscore.laid_out([ids[:25], ids[25:]])
    ctx, ids = lmscore.context(flat, at), flat[at]
    _, grads = net.gradients(ctx, ids)
    loss = lambda: -net.logp(ctx, ids).mean()
    for p, (rows, g) in zip(net.par, grads):
        full = np.zeros_like(p)
        full[rows] += g
        for _ in range(6):
            at = tuple(rng.integers(0, n) for n in p.shape)
            old, eps = p[at], 1e-5
            p[at] = old + eps
            up = loss()
            p[at] = old - eps
            down = loss()
            p[at] = old
            assert (up - down) / (2 * eps) == pytest.approx(full[at], abs=1e-6)


def test_op3_learns_and_tells_repeats(spark):
    """Training on texts lowers the loss on others; a text that a second document repeats scores above itself alone."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    train, rest = docs.where("doc_id % 5 <> 0"), docs.where("doc_id % 5 = 0")
    sums = []
    for rounds in (0, 2):
        vocab, _, net, _ = lmscore.learn(train, rounds=rounds)
        r = lmscore.score(lmscore.tokens(rest, vocab), net).agg(F.sum("__pll"), F.sum("__n_tokens")).first()
        sums.append(r[0] / r[1])
    assert sums[1] > sums[0] + 0.3
    assert lmscore.within_class(np.array([5, 5], np.uint64), np.array([1, 1]), np.array([1, 2]), np.ones((lmscore.KINDS,) * 3)).min() > lmscore.within_class(np.array([5, 5], np.uint64), np.array([1, 1]), np.array([1, 1]), np.ones((lmscore.KINDS,) * 3)).max()


def test_pipeline_classifier_is_trained(spark, monkeypatch):
    """Also after a stage that rejects every labelled bad document the classifier knows bad text."""
    d, models, fit = "/root/testdata/sf0.01", [], quality.fit
    monkeypatch.setattr(quality, "fit", lambda *a, **k: models.append(fit(*a, **k)) or models[-1])
    bad = spark.read.parquet(f"{d}/labels.parquet").where("quality = 0").select("doc_id")
    left = spark.read.parquet(f"{d}/documents.parquet").join(bad, "doc_id", "left_anti")
    out = quality.stage(spark, left, d)
    assert out.columns == left.columns and models[0].trained
    assert len({r[0] for r in quality.score(left, models[0]).select("__score").collect()}) > 100


def test_pipeline_stages(spark, sf):
    import corpus_pipeline as P

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    for name, stage in P.STAGES[:-1]:
        out = stage(spark, docs, sf)
        assert out.columns == docs.columns
        docs = out
    rows = spark.read.parquet(f"{sf}/documents.parquet").orderBy("doc_id").select("doc_id", "text").collect()
    best = {}
    for (k, _), c in zip(rows, near_classes([t for _, t in rows])):
        best[c] = min(best.get(c, k), k)
    kept = [r[0] for r in simhash.stage(spark, spark.read.parquet(f"{sf}/documents.parquet"), sf).select("doc_id").collect()]
    assert sorted(kept) == sorted(best.values())
