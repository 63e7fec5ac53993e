"""Masked pseudo-likelihood: a window network predicts each word from ``REACH`` words on both sides.

A word's probability is that of its class times that of the word within its class.

1. Word counts over the whole corpus. The ``HEAD`` most frequent words are the network's own
   words, in classes of about equal mass by frequency; every other word is in one of ``TAIL``
   classes by its ending; one class is the edge of a text.
2. The network (an embedding for each head word and tail class, a scale for each place of the
   window, one tanh layer, a softmax over classes and one over the words of a class) is trained in
   numpy. In each round every task takes mini-batches of its own texts, from the same weights, and
   the tasks' weights are averaged by the windows they saw. A round takes one place in ``STRIDE``
   of every text, the next round the places beside them, and there are at least as many rounds,
   so every window of every text is learned from.
3. Words of the tail classes, most of the vocabulary, have their probability within the class from
   counts over the whole corpus: between both neighbours' classes, after the left one, before the
   right one, and alone, mixed (``MIX``), with a floor. A text's own tokens are not counted in
   its own score. Tokens travel once, dealt by word.
4. A document's score is the sum over its tokens of the logarithms.

Words are told apart by 64-bit hashes. The network's weights depend in small measure on how the
texts lie in partitions, as with any training by averaged steps; counts do not.

Defined results: null and empty texts have no token, a sum of 0.0 and a null mean; texts of any
length are scored whole; rows that agree in id and text score alike; columns of the input that
share a name with an added one are replaced; an empty table gives an empty result.
"""

from __future__ import annotations

import ctypes
import math
import zlib
from collections import Counter
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..common import bounded_batches, materialise
from .arrowio import append_columns

#: Words the network knows by themselves; classes in all, of which TAIL are classes of other words and one is the edge.
HEAD, KINDS, TAIL = 8000, 128, 31
#: Words seen on each side, width of the hidden layer.
REACH, WIDTH = 3, 32
#: Places of a text that one round takes: one in STRIDE. No place is left out, as ROUNDS is STRIDE or more.
ROUNDS, STRIDE, BATCH, RATE, SEED = 2, 2, 1024, 0.1, 5
#: Shares of a word in its class: between both neighbours, after the left one, before the right one, alone, and the floor.
MIX = (0.35, 0.2, 0.2, 0.2, 0.05)
#: Tokens that a task holds before it passes them on, tokens of a bucket of words, and the least number of buckets.
PASSED, BUCKET, BUCKETS = 400_000, 750_000, 64
#: Tokens that the network scores at once, and rows of a softmax made at once, which stay in a processor's cache.
CHUNK, ROWS = 32768, 2048
#: Scores of a softmax under this bound need no shift before their exponentials are taken.
BOUND = 60.0
#: Rows of an id that are summed for all ids at a time.
FEW = 4
#: Distinct words that a task holds before it passes their counts on.
HELD = 150_000
#: Blocks in which weights travel to be averaged.
BLOCKS = 16


def words_of(text: str | None) -> list[bytes]:
    return (text or "").lower().encode().split()


def word_counts(docs: DataFrame) -> DataFrame:
    """(word, n) over all texts."""

    def count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: Counter = Counter()
        give = lambda: pa.RecordBatch.from_arrays([pa.array(list(held), pa.binary()), pa.array(list(held.values()), pa.int64())], names=["word", "n"])
        for b in batches:
            for t in b.column(0).to_pylist():
                held.update(words_of(t))
                if len(held) > HELD:
                    yield give()
                    held.clear()
        yield give()

    bounded_batches(docs.sparkSession)
    return docs.select("text").mapInArrow(count, "word binary, n long").groupBy("word").agg(F.sum("n").alias("n"))


class Vocabulary:
    """Ids: 0 is the edge, 1 to TAIL are endings, then the head words by rank; ``kind`` is the class of each id."""

    def __init__(self, frequent: list[tuple[bytes, int]]):
        self.known = {w: 1 + TAIL + i for i, (w, _) in enumerate(frequent)}
        n = np.array([c for _, c in frequent], float)
        mid = (np.cumsum(n) - n / 2) / max(n.sum(), 1.0)
        own = KINDS - 1 - TAIL
        cut = np.minimum((mid * own).astype(np.int64), own - 1)
        # classes without a word are left out, so that numbers have no gap
        self.kind = np.concatenate([np.arange(1 + TAIL), 1 + TAIL + np.unique(cut, return_inverse=True)[1].reshape(-1)]).astype(np.int64)
        self.starts = np.searchsorted(self.kind, np.arange(KINDS + 1))
        self.counts = np.concatenate([np.zeros(1 + TAIL), n])

    def of(self, ws: list[bytes]) -> np.ndarray:
        known, crc = self.known, zlib.crc32
        return np.fromiter((known.get(w) or 1 + crc(w[-2:]) % TAIL for w in ws), np.int64, len(ws))

    def ids(self, text: str | None) -> np.ndarray:
        return self.of(words_of(text))


def tokens(docs: DataFrame, vocab: Vocabulary) -> DataFrame:
    """docs without the text, with ``__n_tokens``, ``__ids`` (two bytes a token) and ``__tail`` (hashes of the tokens outside the head)."""
    sent = docs.sparkSession.sparkContext.broadcast(vocab)
    added = T.StructType([T.StructField("__n_tokens", T.LongType()), T.StructField("__ids", T.BinaryType()), T.StructField("__tail", T.BinaryType())])

    def make():
        v, h = sent.value, xxhash.xxh3_64_intdigest

        def one(text):
            ws = words_of(text)
            ids = v.of(ws)
            tail = np.flatnonzero(ids <= TAIL).tolist()
            return len(ws), ids.astype(np.uint16).tobytes(), np.fromiter((h(ws[i]) for i in tail), np.uint64, len(tail)).tobytes()

        return lambda texts: [list(c) for c in zip(*map(one, texts))] if texts else [[], [], []]

    return append_columns(docs, ["text"], make, added).drop("text")


def _ids(column: pa.Array) -> list[np.ndarray]:
    return [np.frombuffer(x, np.uint16).astype(np.int64) for x in column.to_pylist()]


def cells(kinds: np.ndarray) -> np.ndarray:
    """Number of each token's window of classes: left, right, centre in base KINDS."""
    edged = np.concatenate([[0], kinds, [0]])
    return (edged[:-2] * KINDS + edged[2:]) * KINDS + kinds


def window_counts(toks: DataFrame, vocab: Vocabulary) -> DataFrame:
    """(cell, n) over all texts."""
    kind = vocab.kind

    def count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(KINDS**3, np.int64)
        for b in batches:
            texts = [kind[x] for x in _ids(b.column(0))]
            if texts:
                at, n = np.unique(np.concatenate([cells(k) for k in texts]), return_counts=True)
                total[at] += n
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(total[at])], names=["cell", "n"])

    bounded_batches(toks.sparkSession)
    return toks.select("__ids").mapInArrow(count, "cell int, n long").groupBy("cell").agg(F.sum("n").alias("n"))


def laid_out(texts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """All tokens of some texts with edges between the texts, where the tokens are, and their places in their texts."""
    gap = np.zeros(REACH, np.int64)
    flat = np.concatenate([gap, *[p for t in texts for p in (t, gap)]])
    sizes = np.array([len(t) for t in texts], np.int64)
    place = np.arange(sizes.sum()) - np.repeat(np.cumsum(sizes) - sizes, sizes)
    at = REACH + np.arange(sizes.sum()) + np.repeat(np.arange(len(sizes)), sizes) * REACH
    return flat, at, place


def context(flat: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Ids beside the tokens at these positions, a row for each place of the window."""
    return np.stack([flat[at + o] for o in range(-REACH, REACH + 1) if o])


@dataclass
class Network:
    """Embeddings, place scales, hidden bias, class weights and bias, word weights and bias."""

    kind: np.ndarray
    starts: np.ndarray
    par: list[np.ndarray]

    @staticmethod
    def fresh(vocab: Vocabulary, kind_counts: np.ndarray, width: int = WIDTH, seed: int = SEED) -> Network:
        rng, n = np.random.default_rng(seed), len(vocab.kind)
        weak = lambda *s: rng.normal(0, 0.1, s)
        par = [weak(n, width), 1 + weak(2 * REACH, width), np.zeros(width), weak(width, KINDS), np.log(kind_counts + 0.1) - math.log(kind_counts.sum() + 0.1 * KINDS), weak(n, width) * 0.1, np.log(vocab.counts + 1e-3)]
        return Network(vocab.kind, vocab.starts, [p.astype(np.float32) for p in par])

    def hidden(self, ctx: np.ndarray, placed: list[np.ndarray] | None = None) -> np.ndarray:
        """The hidden layer; ``placed`` are the embeddings scaled for each place, made once for many windows."""
        e, s, b = self.par[:3]
        x = np.repeat(b[None], ctx.shape[1], 0)
        for k, c in enumerate(ctx):
            x += np.take(placed[k], c, 0) if placed else np.take(e, c, 0) * s[k]
        return np.tanh(x, out=x)

    def heads(self, kinds: np.ndarray):
        """For each class of several words among ``kinds``: its rows, and its first and last word."""
        order = np.argsort(kinds, kind="stable")
        found, first = np.unique(kinds[order], return_index=True)
        for c, rows in zip(found.tolist(), np.split(order, first[1:])):
            lo, hi = int(self.starts[c]), int(self.starts[c + 1])
            if hi - lo > 1:
                yield rows, lo, hi

    def logp(self, ctx: np.ndarray, ids: np.ndarray) -> np.ndarray:
        """Log-probability of each centre: of its class, and of the word in it where the network knows the word."""
        out = np.zeros(len(ids), np.float64)
        e, s, _, cw, cb, ww, wb = self.par
        placed = [e * x for x in s] if len(ids) > len(e) else None
        # the hidden layer lies within 1 of 0, which bounds every score
        flat = max((np.abs(cw).sum(0) + np.abs(cb)).max(), (np.abs(ww).sum(1) + np.abs(wb)).max()) < BOUND

        def add(got, rows, h, weights, bias, y):
            one = np.ones(weights.shape[1], np.float32)
            for i in range(0, len(y), ROWS):
                z = h[i : i + ROWS] @ weights
                z += bias
                if not flat:
                    z -= z.max(1, keepdims=True)
                mine = z[np.arange(len(z)), y[i : i + ROWS]].astype(np.float64)
                got[rows[i : i + ROWS]] += mine - np.log(np.exp(z, out=z) @ one)

        h, k = self.hidden(ctx, placed), self.kind[ids]
        add(out, np.arange(len(ids)), h, cw, cb, k)
        for rows, lo, hi in self.heads(k):
            add(out, rows, h[rows], ww[lo:hi].T, wb[lo:hi], ids[rows] - lo)
        return out

    def gradients(self, ctx: np.ndarray, ids: np.ndarray):
        """Loss and gradients of the mean over a batch; those of embeddings and words as (rows, values).

        Exponentials stay as they are: what divides them is put to the hidden layer, which is narrower.
        """
        e, s, b, cw, cb, ww, wb = self.par
        k = self.kind[ids]
        order = np.argsort(k.astype(np.uint8), kind="stable")  # by class, for the words
        ctx, ids, k, n, real = ctx[:, order], ids[order], k[order], len(ids), e.dtype
        x = np.take(e, ctx.ravel(), 0).reshape(*ctx.shape, -1)
        h = np.einsum("knw,kw->nw", x, s)
        h += b
        np.tanh(h, out=h)
        z, at = h @ cw, np.arange(n)
        z += cb
        if not -BOUND < z.min() <= z.max() < BOUND:
            z -= z.max(1, keepdims=True)
        np.exp(z, out=z)
        total = z @ np.ones(z.shape[1], real)
        loss = -np.log(z[at, k] / total + 1e-30).sum()
        z[at, k] -= total
        share = (1 / (n * total)).astype(real)
        gc, gcb, dh = (h * share[:, None]).T @ z, share @ z, z @ cw.T
        dh *= share[:, None]
        more, *words = self._word_gradients(h, ids, k, dh)
        h *= h
        dh *= np.subtract(1, h, out=h)
        gs = np.einsum("knw,nw->kw", x, dh)
        np.multiply(dh, s[:, None], out=x)
        return (loss + more) / n, [_summed_rows(ctx.ravel(), x.reshape(-1, x.shape[2])), (slice(None), gs), (slice(None), dh.sum(0)), (slice(None), gc), (slice(None), gcb), *words]

    def _word_gradients(self, h: np.ndarray, ids: np.ndarray, k: np.ndarray, dh: np.ndarray):
        """Loss and gradients of words within their classes, for rows sorted by class; ``dh`` is added to. Scores lie class by class, words by rows, in one flat array."""
        ww, wb, n, real = *self.par[5:], len(ids), h.dtype
        first = np.flatnonzero(np.concatenate([[True], k[1:] != k[:-1]]))
        rows, lo = np.diff(np.append(first, n)), self.starts[k[first]]
        size = self.starts[k[first] + 1] - lo
        first, rows, lo, size = (v[size > 1] for v in (first, rows, lo, size))
        if not len(first):
            return 0.0, (slice(0, 0), ww[:0]), (slice(0, 0), wb[:0])
        span = slice(int(lo[0]), int(lo[-1] + size[-1]))
        words = np.concatenate([ww[span], wb[span, None]], 1)
        across = np.concatenate([h.T, np.ones((1, n), real)])
        gw, gb = np.empty_like(ww[span]), np.empty_like(wb[span])
        ends = np.cumsum(rows * size)
        flat, total, one, parts, at = np.empty(ends[-1], real), np.ones(n, real), np.ones(int(size.max()), real), [], 0
        for i, r, l, m, end in zip(first.tolist(), rows.tolist(), (lo - lo[0]).tolist(), size.tolist(), ends.tolist()):
            z, w = flat[end - r * m : end].reshape(m, r), words[l : l + m]
            np.dot(w, across[:, i : i + r], out=z)
            if l > at:  # classes without a row
                gw[at:l], gb[at:l] = 0, 0
            at = l + m
            parts.append((z, w, i, i + r, l, at))
        if not -BOUND < flat.min() <= flat.max() < BOUND:
            for z, *_ in parts:
                z -= z.max(0)
        np.exp(flat, out=flat)
        for z, _, i, j, _, _ in parts:
            np.dot(one[: len(z)], z, out=total[i:j])
        own = np.repeat(first - np.cumsum(rows) + rows, rows) + np.arange(rows.sum())
        mine = np.repeat(ends - rows * size - first, rows) + own + (ids[own] - np.repeat(lo, rows)) * np.repeat(rows, rows)
        loss = -np.log(flat[mine] / total[own] + 1e-30).sum()
        flat[mine] -= total[own]
        share = (1 / (n * total)).astype(real)
        shared, back = h * share[:, None], np.zeros_like(dh)
        for z, w, i, j, l, end in parts:
            np.dot(z, shared[i:j], out=gw[l:end])
            np.dot(z, share[i:j], out=gb[l:end])
            np.dot(z.T, ww[span.start + l : span.start + end], out=back[i:j])
        back *= share[:, None]
        dh += back
        return loss, (span, gw), (span, gb)

    def step(self, ctx: np.ndarray, ids: np.ndarray, seen: list[np.ndarray], rate: float = RATE) -> float:
        """One step of adaptive descent; ``seen`` holds the summed squares of gradients."""
        loss, grads = self.gradients(ctx, ids)
        for p, a, (rows, g) in zip(self.par, seen, grads):
            if isinstance(rows, slice):
                p, a = p[rows], a[rows]
                for i in range(0, len(p), ROWS // 2):  # pieces that stay in a processor's cache
                    _descend(p[i : i + ROWS // 2], a[i : i + ROWS // 2], g[i : i + ROWS // 2], rate)
            else:
                pr, ar = np.take(p, rows, 0), np.take(a, rows, 0)
                _descend(pr, ar, g, rate)
                p[rows], a[rows] = pr, ar
        return loss


def keep_memory() -> None:
    """What this process frees of arrays of up to 32 MB it keeps, up to 256 MB, and need not ask the system for again (glibc; elsewhere nothing changes)."""
    try:
        put = ctypes.CDLL(None).mallopt
    except (OSError, AttributeError, TypeError):
        return
    put(-1, 256 << 20)  # M_TRIM_THRESHOLD
    put(-3, 32 << 20)  # M_MMAP_THRESHOLD


def _descend(p: np.ndarray, a: np.ndarray, g: np.ndarray, rate: float) -> None:
    """Parameters and summed squares of their gradients moved in place; g is used up."""
    t = g * g
    a += t
    np.sqrt(a, out=t)
    t += 1e-6
    g /= t
    g *= rate
    p -= g


def _summed_rows(ids: np.ndarray, vals: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The different ids and the sums of their rows: the first few rows of all ids at a time, what is left of frequent ids by segments."""
    order = np.argsort(ids.astype(np.uint16), kind="stable")
    found = ids[order]
    first = np.flatnonzero(np.concatenate([[True], found[1:] != found[:-1]]))
    n = np.diff(np.append(first, len(ids)))
    out = np.take(vals, order[first], 0)
    for r in range(1, FEW):
        more = np.flatnonzero(n > r)
        out[more] += np.take(vals, order[first[more] + r], 0)
    more = np.flatnonzero(n > FEW)
    if len(more):
        left = n[more] - FEW
        starts = np.cumsum(left) - left
        at = np.repeat(first[more] + FEW - starts, left) + np.arange(left.sum())
        out[more] += np.add.reduceat(np.take(vals, order[at], 0), starts, 0)
    return found[first], out


def packed(par: list[np.ndarray]) -> np.ndarray:
    return np.concatenate([p.ravel() for p in par])


def unpacked(flat: np.ndarray, like: list[np.ndarray]) -> list[np.ndarray]:
    ends = np.cumsum([p.size for p in like])
    return [x.reshape(p.shape).astype(np.float32) for x, p in zip(np.split(flat, ends[:-1]), like)]


def train_round(toks: DataFrame, net: Network, turn: int, *, stride: int = STRIDE) -> Network:
    """Every task's own steps from ``net``, averaged; weights are summed block by block, each task streaming through its blocks."""
    sent = toks.sparkSession.sparkContext.broadcast(net)

    def steps(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keep_memory()
        start = sent.value
        mine = Network(start.kind, start.starts, [p.copy() for p in start.par])
        seen, held, n, rng = [np.zeros_like(p) for p in mine.par], [], 0, np.random.default_rng(SEED + turn)

        def run():
            ctx, ids = np.concatenate([c for c, _ in held], 1), np.concatenate([i for _, i in held])
            order = rng.permutation(len(ids))
            for i in range(0, len(ids), BATCH):
                mine.step(ctx[:, order[i : i + BATCH]], ids[order[i : i + BATCH]], seen)
            held.clear()
            return len(ids)

        for b in batches:
            texts = [x for x in _ids(b.column(0)) if len(x)]
            if texts:
                flat, at, place = laid_out(texts)
                at = at[place % stride == turn % stride]
                for a in np.split(at, range(CHUNK, len(at), CHUNK)):
                    held.append((context(flat, a), flat[a]))
                    if sum(len(h[1]) for h in held) >= 32 * BATCH:
                        n += run()
        n += run() if held else 0
        if n:
            parts = np.array_split(packed(mine.par), BLOCKS)
            yield pa.RecordBatch.from_arrays([pa.array(range(BLOCKS), pa.int32()), pa.array([n] * BLOCKS, pa.int64()), pa.array([p.tobytes() for p in parts], pa.binary())], names=["block", "n", "w"])

    def mean(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, list] = {}
        for b in batches:
            for k, n, w in zip(*(b.column(i).to_pylist() for i in range(3))):
                at = sums.setdefault(k, [0, 0.0])
                at[0], at[1] = at[0] + n, at[1] + n * np.frombuffer(w, np.float32).astype(np.float64)
        yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int32()), pa.array([(s[1] / s[0]).astype(np.float32).tobytes() for s in sums.values()], pa.binary())], names=["block", "w"])

    bounded_batches(toks.sparkSession)
    given = toks.select("__ids").mapInArrow(steps, "block int, n long, w binary")
    got = given.repartition(BLOCKS, "block").mapInArrow(mean, "block int, w binary").collect()
    if not got:
        return net
    flat = np.concatenate([np.frombuffer(r[1], np.float32) for r in sorted(got, key=lambda r: r[0])])
    return Network(net.kind, net.starts, unpacked(flat, net.par))


def learn(docs: DataFrame, *, rounds: int = ROUNDS, stride: int = STRIDE) -> tuple[Vocabulary, np.ndarray, Network, DataFrame]:
    """Vocabulary, counts of class windows (left, right, centre), the trained network and the stored tokens of docs."""
    top = word_counts(docs).orderBy(F.desc("n"), "word").limit(HEAD).collect()
    vocab = Vocabulary([(bytes(r[0]), int(r[1])) for r in top])
    toks = materialise(tokens(docs, vocab), "lm-tokens")
    seen = window_counts(toks, vocab).toArrow()
    counts = np.zeros(KINDS**3, np.int64)
    counts[seen.column("cell").to_numpy()] = seen.column("n").to_numpy()
    counts = counts.reshape(KINDS, KINDS, KINDS)
    net = Network.fresh(vocab, counts.sum((0, 1)))
    for turn in range(rounds):
        net = train_round(toks, net, turn, stride=stride)
    return vocab, counts, net, toks


def score(toks: DataFrame, net: Network) -> DataFrame:
    """Tokens with ``__pll``, the network's part of the score. The network is of fixed size and is broadcast."""
    sent = toks.sparkSession.sparkContext.broadcast(net)

    def make():
        keep_memory()
        m = sent.value

        def fn(rows):
            ids = [np.frombuffer(x, np.uint16).astype(np.int64) for x in rows]
            sizes = np.array([len(i) for i in ids], np.int64)
            if not sizes.sum():
                return [[0.0] * len(ids)]
            flat, at, _ = laid_out(ids)
            logp = np.concatenate([m.logp(context(flat, a), flat[a]) for a in np.split(at, range(CHUNK, len(at), CHUNK))])
            return [np.bincount(np.repeat(np.arange(len(ids)), sizes), logp, len(ids)).tolist()]

        return fn

    return append_columns(toks, ["__ids"], make, T.StructType([T.StructField("__pll", T.DoubleType())]))


def within_class(word: np.ndarray, cell: np.ndarray, key: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Log-probability of each token's word within its class, from the tokens of other texts; all tokens of these words must be given."""
    left, right, kind = cell // KINDS**2, cell // KINDS % KINDS, cell % KINDS
    _, w = np.unique(word, return_inverse=True)
    _, text = np.unique(key, return_inverse=True)

    def others(code):
        """Tokens of the same code in other texts."""
        _, at, n = np.unique(code, return_inverse=True, return_counts=True)
        _, own, m = np.unique(at * (int(text.max()) + 1) + text, return_inverse=True, return_counts=True)
        return n[at] - m[own]

    total = counts.sum((0, 1))[kind]
    shares = (
        others((w * KINDS + left) * KINDS + right) / counts[left, right, kind],
        others(w * KINDS + left) / counts.sum(1)[left, kind],
        others(w * KINDS + right) / counts.sum(0)[right, kind],
        others(w) / total,
        1 / (total + 1.0),
    )
    return np.log(sum(m * s for m, s in zip(MIX, shares)))


def row_key() -> Column:
    """Rows that agree in id and text share a key, and their score."""
    return F.xxhash64("doc_id", "text")


def word_sums(toks: DataFrame, vocab: Vocabulary, counts: np.ndarray) -> DataFrame:
    """(__key, __s): the summed ``within_class`` of each key's tokens outside the head, over all its rows.

    The sums go back as a row for each key and bucket, at most one a token.
    """
    buckets = max(BUCKETS, -(-int(counts[:, :, 1 : 1 + TAIL].sum()) // BUCKET))
    sent, kind = toks.sparkSession.sparkContext.broadcast(counts), vocab.kind

    def deal(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0

        def give():
            word, cell, key = (np.concatenate(c) for c in zip(*held))
            to = (word % np.uint64(buckets)).astype(np.int32)
            order = np.lexsort((word, to))
            word, cell, key, to = word[order], cell[order], key[order], to[order]
            ends = np.searchsorted(to, np.arange(buckets + 1))
            rows = [(b, i, j, *np.unique(key[i:j], return_inverse=True)) for b, (i, j) in enumerate(zip(ends[:-1].tolist(), ends[1:].tolist())) if j > i]
            parts = [[word[i:j].tobytes() for _, i, j, _, _ in rows], [cell[i:j].tobytes() for _, i, j, _, _ in rows], [k.tobytes() for *_, k, _ in rows], [at.astype(np.int32).tobytes() for *_, at in rows]]
            held.clear()
            return pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int32()), *[pa.array(p, pa.binary()) for p in parts]], names=["bucket", "word", "cell", "key", "at"])

        for b in batches:
            for ids, tail, key in zip(_ids(b.column(0)), b.column(1).to_pylist(), b.column(2).to_pylist()):
                if tail:
                    held.append((np.frombuffer(tail, np.uint64), cells(kind[ids])[ids <= TAIL].astype(np.int32), np.full(len(tail) // 8, key, np.int64)))
                    n += len(tail) // 8
            if n >= PASSED:
                yield give()
                n = 0
        if held:
            yield give()

    def total(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, bucket = [], None

        def give():
            word, cell, key = (np.concatenate(c) for c in zip(*held))
            logp = within_class(word, cell.astype(np.int64), key, sent.value)
            keys, at = np.unique(key, return_inverse=True)
            return pa.RecordBatch.from_arrays([pa.array(keys), pa.array(np.bincount(at, logp))], names=["__key", "__s"])

        for b in batches:
            for to, word, cell, key, at in zip(*(b.column(k).to_pylist() for k in range(5))):
                if bucket not in (None, to):
                    yield give()
                    held.clear()
                bucket = to
                held.append((np.frombuffer(word, np.uint64), np.frombuffer(cell, np.int32), np.frombuffer(key, np.int64)[np.frombuffer(at, np.int32)]))
        if held:
            yield give()

    bounded_batches(toks.sparkSession, 64)
    dealt = toks.select("__ids", "__tail", "__key").mapInArrow(deal, "bucket int, word binary, cell binary, key binary, at binary")
    sorted_ = dealt.repartition(buckets, "bucket").sortWithinPartitions("bucket")
    return sorted_.mapInArrow(total, "__key long, __s double").groupBy("__key").agg(F.sum("__s").alias("__s"))


def op3_masked_pll(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text").withColumn("__key", row_key())
    vocab, counts, net, toks = learn(docs)
    copies = toks.groupBy("__key").agg(F.count("*").alias("__copies"))
    words = word_sums(toks, vocab, counts).join(copies, "__key").select("__key", (F.col("__s") / F.col("__copies")).alias("__words"))
    out = score(toks.drop("__tail"), net).drop("__ids").join(words, "__key", "left")
    n, s = F.col("__n_tokens"), F.col("__pll") + F.coalesce("__words", F.lit(0.0))
    return out.select("doc_id", n.alias("n_tokens"), F.round(s, 4).alias("pll"), F.round(F.try_divide(s, n.cast("double")), 6).alias("mean_pll"))
