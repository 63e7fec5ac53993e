"""Linear-chain conditional random field: L-BFGS training on Spark, decoding native or in Arrow.

Training data are sequences of integer feature ids, stored once; every evaluation is one job in
which each task adds up loss and gradient of its tables for all folds at once, so ten folds need
one scan. Weights (features x labels) are broadcast; the tasks' gradients are summed on executors,
a task for each fold, and the driver gets one copy for each fold however many tasks there are.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..common import materialise, small


@dataclass
class CrfModel:
    labels: list[str]
    vocab: dict[str, int]
    weights: np.ndarray  # (features + 1 bias, labels)
    trans: np.ndarray
    start: np.ndarray
    end: np.ndarray
    iterations: int = 0
    loss: float = 0.0

    def integers(self, unit: float = 1e6) -> tuple[np.ndarray, ...]:
        """Weights in fixed-point units, so that sums do not depend on their order."""
        return tuple(np.rint(x * unit).astype(np.int64) for x in (self.weights, self.trans, self.start, self.end))


def _lse(x: np.ndarray, axis: int) -> np.ndarray:
    m = x.max(axis, keepdims=True)
    return (m + np.log(np.exp(x - m).sum(axis, keepdims=True))).squeeze(axis)


def forward_backward(e: np.ndarray, trans: np.ndarray, start: np.ndarray, end: np.ndarray):
    """log Z, row marginals and summed transition marginals of equal-length sequences e (batch, n, labels)."""
    b, n, k = e.shape
    al, be = np.empty_like(e), np.empty_like(e)
    al[:, 0] = start + e[:, 0]
    for t in range(1, n):
        al[:, t] = _lse(al[:, t - 1][:, :, None] + trans, 1) + e[:, t]
    be[:, -1] = end
    for t in range(n - 2, -1, -1):
        be[:, t] = _lse(trans + (e[:, t + 1] + be[:, t + 1])[:, None, :], 2)
    z = _lse(al[:, -1] + end, 1)
    marg = np.exp(al + be - z[:, None, None])
    pair = np.zeros((k, k))
    for t in range(n - 1):
        pair += np.exp(al[:, t][:, :, None] + trans + (e[:, t + 1] + be[:, t + 1])[:, None, :] - z[:, None, None]).sum(0)
    return z, marg, pair


def log_partition(e: np.ndarray, trans: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """log Z of equal-length sequences."""
    al = start + e[:, 0]
    for t in range(1, e.shape[1]):
        al = _lse(al[:, :, None] + trans, 1) + e[:, t]
    return _lse(al + end, 1)


def viterbi(e: np.ndarray, trans: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Best paths and their scores of equal-length sequences; ties go to the lower label."""
    b, n, k = e.shape
    s, back = start + e[:, 0], np.zeros((b, n, k), np.int64)
    for t in range(1, n):
        m = s[:, :, None] + trans
        back[:, t] = m.argmax(1)
        s = m.max(1) + e[:, t]
    s = s + end
    path = np.zeros((b, n), np.int64)
    path[:, -1] = s.argmax(1)
    for t in range(n - 1, 0, -1):
        path[:, t - 1] = back[np.arange(b), t, path[:, t]]
    return path, s.max(1)


def block_viterbi(e: np.ndarray, trans: np.ndarray, start: np.ndarray, end: np.ndarray, block: int = 4096) -> np.ndarray:
    """Best path of one long sequence by max-plus products of blocks, whose edges are fixed first."""
    n, k = e.shape
    cuts = [(i, min(i + block, n)) for i in range(0, n, block)]
    prods = []
    for i, j in cuts:  # (label before the block, label at its end)
        p = np.broadcast_to((start + e[i]), (k, k)).copy() if i == 0 else trans + e[i]
        for t in range(i + 1, j):
            p = (p[:, :, None] + trans[None]).max(1) + e[t]
        prods.append(p)
    best = [prods[0][0]]
    for p in prods[1:]:
        best.append((best[-1][:, None] + p).max(0))
    edge = [int((best[-1] + end).argmax())]
    for i in range(len(prods) - 1, 0, -1):
        edge.append(int((best[i - 1] + prods[i][:, edge[-1]]).argmax()))
    edge = edge[::-1]
    out = []
    for b, (i, j) in enumerate(cuts):
        first = start if b == 0 else trans[edge[b - 1]]
        last = np.full(k, np.iinfo(np.int64).min // 4 if e.dtype.kind == "i" else -1e300)
        last[edge[b]] = 0
        out.append(viterbi(e[None, i:j], trans, first, last)[0][0])
    return np.concatenate(out)


def numbered(feats: DataFrame, vocab: dict[str, int], labels: list[str]) -> DataFrame:
    """(doc_id, table_id, row_no, y, ids, vals) of feature rows (.., label, feats): names become ids inside the row, names outside the vocabulary go."""
    sent = feats.sparkSession.sparkContext.broadcast(sorted(vocab, key=vocab.get))
    y = F.array_position(F.array(*map(F.lit, labels)), F.col("label")).cast("int") - 1

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = pa.array(sent.value, pa.string())
        for b in batches:
            lists = b.column(4)
            lists = lists.cast(pa.list_(lists.type.value_type)) if not pa.types.is_list(lists.type) else lists
            flat, sizes = lists.flatten(), pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False)
            ids = pc.index_in(flat.field("name"), value_set=names)
            known = ids.is_valid().to_numpy(zero_copy_only=False)
            ends = np.concatenate([[0], np.cumsum(known)])[np.concatenate([[0], np.cumsum(sizes)])]
            offsets = pa.array(ends.astype(np.int32))
            parts = [pa.ListArray.from_arrays(offsets, x.filter(pa.array(known))) for x in (ids.cast(pa.int32()), flat.field("value"))]
            yield pa.RecordBatch.from_arrays([*b.columns[:4], *parts], names=["doc_id", "table_id", "row_no", "y", "ids", "vals"])

    return feats.select("doc_id", "table_id", "row_no", y.alias("y"), "feats").mapInArrow(run, "doc_id long, table_id long, row_no int, y int, ids array<int>, vals array<double>")


def sequences(feats: DataFrame, vocab: dict[str, int], labels: list[str], folds: DataFrame | None = None) -> DataFrame:
    """(doc_id, table_id, n, sizes, ids, vals, y, fold) of feature rows (doc_id, table_id, row_no, label, feats); one exchange, by table."""
    one = numbered(feats, vocab, labels).groupBy("doc_id", "table_id").agg(F.array_sort(F.collect_list(F.struct("row_no", "ids", "vals", "y"))).alias("s"))
    out = one.select("doc_id", "table_id", F.size("s").alias("n"), F.transform("s", lambda x: F.size(x["ids"])).alias("sizes"), F.flatten("s.ids").alias("ids"), F.flatten("s.vals").alias("vals"), F.col("s.y").alias("y"))
    return out.join(small(folds, "fold-of"), "doc_id") if folds is not None else out.withColumn("fold", F.lit(-1))


def vocabulary(feats: DataFrame, min_count: int = 1) -> dict[str, int]:
    """Feature names to ids, in order of names; the number of names is bounded by attributes x bins."""
    names = feats.select(F.explode("feats.name").alias("name")).groupBy("name").count().where(F.col("count") >= min_count).orderBy("name").select("name").collect()
    return {r[0]: i for i, r in enumerate(names)}


def _groups(batch: pa.RecordBatch):
    """Tables of equal length together: (indices, n)."""
    n = np.array(batch.column("n"))
    for size in np.unique(n):
        yield np.flatnonzero(n == size), int(size)


def _flat(batch: pa.RecordBatch, name: str) -> np.ndarray:
    return batch.column(name).flatten().to_numpy(zero_copy_only=False)


def _parts(batch: pa.RecordBatch):
    """Sizes of the rows, and ids and values of their features, one after another."""
    return _flat(batch, "sizes").astype(np.int64), _flat(batch, "ids").astype(np.int64), _flat(batch, "vals")


def _emissions(parts, w: np.ndarray) -> np.ndarray:
    """Per row the summed weights of its features; w is (features + 1, labels), its last row counts for every row."""
    sizes, ids, vals = parts
    e = np.repeat(w[-1:], len(sizes), 0)
    some = sizes > 0
    if some.any():
        e[some] += np.add.reduceat(w[ids] * vals[:, None].astype(w.dtype), (np.cumsum(sizes) - sizes)[some], 0)
    return e


def _partials(k_feats: int, k: int, sent, active: list[int]):
    """Loss and gradient of a task's tables for each fold in ``active``; ``sent`` holds the weights (a broadcast)."""
    size = (k_feats + 1) * k

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        theta = sent.value
        loss, grad = np.zeros(len(active)), np.zeros((len(active), theta.shape[1]))
        for b in batches:
            if not b.num_rows:
                continue
            fold, ys, parts = np.array(b.column("fold")), _flat(b, "y").astype(np.int64), _parts(b)
            offs = np.concatenate([[0], np.cumsum(np.array(b.column("n")))])
            row = np.repeat(np.arange(len(parts[0])), parts[0])
            for a, f in enumerate(active):
                w, trans, start, end = unpack(theta[a], k_feats, k)
                e = _emissions(parts, w)
                d = np.zeros_like(e)
                for at, n in _groups(b):
                    at = at[fold[at] != f] if f >= 0 else at
                    if not len(at):
                        continue
                    pos = offs[at][:, None] + np.arange(n)
                    y, ee = ys[pos], e[pos]
                    z, marg, pair = forward_backward(ee, trans, start, end)
                    gold = np.take_along_axis(ee, y[:, :, None], 2).sum((1, 2)) + start[y[:, 0]] + end[y[:, -1]] + trans[y[:, :-1], y[:, 1:]].sum(1)
                    loss[a] += (z - gold).sum()
                    gs, ge = marg[:, 0].sum(0), marg[:, -1].sum(0)
                    np.subtract.at(gs, y[:, 0], 1)
                    np.subtract.at(ge, y[:, -1], 1)
                    np.subtract.at(pair, (y[:, :-1].ravel(), y[:, 1:].ravel()), 1)
                    np.put_along_axis(marg, y[:, :, None], np.take_along_axis(marg, y[:, :, None], 2) - 1, 2)
                    d[pos] += marg
                    grad[a, size : size + k * k] += pair.ravel()
                    grad[a, size + k * k : size + k * k + k] += gs
                    grad[a, size + k * k + k :] += ge
                gw = np.stack([np.bincount(parts[1], d[row, j] * parts[2], k_feats + 1) for j in range(k)], 1)
                gw[-1] += d.sum(0)
                grad[a, :size] += gw.ravel()
        yield pa.RecordBatch.from_arrays([pa.array(range(len(active)), pa.int32()), pa.array(loss), pa.array([g.tobytes() for g in grad], pa.binary())], names=["a", "loss", "grad"])

    return run


def _summed(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """One row for each fold from those of all tasks."""
    total: dict[int, list] = {}
    for b in batches:
        for a, loss, grad in zip(*(b.column(i).to_pylist() for i in range(3))):
            at = total.setdefault(a, [0.0, 0.0])
            at[0], at[1] = at[0] + loss, at[1] + np.frombuffer(grad)
    yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int32()), pa.array([t[0] for t in total.values()], pa.float64()), pa.array([t[1].tobytes() for t in total.values()], pa.binary())], names=["a", "loss", "grad"])


def unpack(theta: np.ndarray, k_feats: int, k: int):
    size = (k_feats + 1) * k
    return theta[:size].reshape(k_feats + 1, k), theta[size : size + k * k].reshape(k, k), theta[size + k * k : size + k * k + k], theta[size + k * k + k :]


def lbfgs(fun, x: np.ndarray, memory: int = 10, max_iter: int = 60, tol: float = 1e-4):
    """Two-loop L-BFGS with backtracking on each row of x separately; ``fun(x, rows)`` gives losses and gradients."""
    active = list(range(len(x)))
    f, g = fun(x, active)
    pairs = [[] for _ in x]
    its = np.zeros(len(x), int)
    for _ in range(max_iter):
        if not active:
            break
        d = {}
        for i in active:
            q, al = g[i].copy(), []
            for s, y in reversed(pairs[i]):
                a = s @ q / (s @ y)
                al.append(a)
                q -= a * y
            q *= (pairs[i][-1][0] @ pairs[i][-1][1]) / (pairs[i][-1][1] @ pairs[i][-1][1]) if pairs[i] else 1 / max(np.linalg.norm(g[i]), 1e-12)
            for (s, y), a in zip(pairs[i], reversed(al)):
                q += s * (a - y @ q / (s @ y))
            d[i] = -q
        step, todo = {i: 1.0 for i in active}, list(active)
        new_x, new_f, new_g = x.copy(), f.copy(), g.copy()
        for _ in range(12):
            for i in todo:
                new_x[i] = x[i] + step[i] * d[i]
            ff, gg = fun(new_x, todo)
            for i in todo:
                new_f[i], new_g[i] = ff[i], gg[i]
            todo = [i for i in todo if not new_f[i] <= f[i] + 1e-4 * step[i] * (g[i] @ d[i])]
            if not todo:
                break
            for i in todo:
                step[i] /= 2
        for i in todo:  # no step helps: leave it
            new_x[i], new_f[i], new_g[i] = x[i], f[i], g[i]
        still = []
        for i in active:
            its[i] += 1
            s, y = new_x[i] - x[i], new_g[i] - g[i]
            if s @ y > 1e-10:
                pairs[i] = [*pairs[i][-(memory - 1) :], (s, y)]
            if i not in todo and abs(f[i] - new_f[i]) > tol * max(abs(new_f[i]), 1.0):
                still.append(i)
        x, f, g, active = new_x, new_f, new_g, still
    return x, f, its


def fit(seqs: DataFrame, vocab: dict[str, int], labels: list[str], *, l2: float = 1.0, memory: int = 10, max_iter: int = 60, tol: float = 1e-4, folds: list[int] | None = None) -> list[CrfModel]:
    """A model for each fold in ``folds`` (trained on the other folds), or one trained on everything."""
    folds = folds if folds is not None else [-1]
    kf, k = len(vocab), len(labels)
    data = materialise(seqs, "crf-sequences")
    sc, p = seqs.sparkSession.sparkContext, (kf + 1) * k + k * k + 2 * k
    schema = "a int, loss double, grad binary"

    def fun(x, rows):
        loss, grad = np.zeros(len(x)), np.zeros_like(x)
        sent = sc.broadcast(x[rows])
        parts = data.mapInArrow(_partials(kf, k, sent, [folds[i] for i in rows]), schema)
        for a, value, g in parts.repartition(len(rows), "a").mapInArrow(_summed, schema).collect():
            loss[rows[a]], grad[rows[a]] = value, np.frombuffer(g)
        sent.destroy()
        loss[rows] += l2 / 2 * (x[rows] ** 2).sum(1)
        grad[rows] += l2 * x[rows]
        return loss, grad

    x, f, its = lbfgs(fun, np.zeros((len(folds), p)), memory, max_iter, tol)
    return [CrfModel(labels, vocab, *unpack(x[i], kf, k), int(its[i]), float(f[i])) for i in range(len(folds))]


def _weighed(seqs: DataFrame, models: dict[int, CrfModel], give, schema: str) -> DataFrame:
    """``give(batch, model's parts)`` for the tables of each fold in a batch, by the fold's model, or model -1; no shuffle."""
    sent = seqs.sparkSession.sparkContext.broadcast({f: (m.integers(), m.labels, (m.weights, m.trans, m.start, m.end)) for f, m in models.items()})

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fold = np.array(b.column("fold"))
            for f, model in sent.value.items():
                part = b if f < 0 else b.filter(pa.array(fold == f))
                if part.num_rows:
                    yield give(part, model)

    return seqs.mapInArrow(run, schema)


def decode(seqs: DataFrame, models: dict[int, CrfModel]) -> DataFrame:
    """(doc_id, table_id, fold, labels, mean_logprob) by the fold's model, or model -1; no shuffle."""

    def give(b, model):
        ints, labels, reals = model
        parts, out, score = _parts(b), [None] * b.num_rows, np.zeros(b.num_rows)
        offs = np.concatenate([[0], np.cumsum(np.array(b.column("n")))])
        real, whole = _emissions(parts, reals[0]), np.rint(_emissions(parts, ints[0].astype(float))).astype(np.int64)
        _, trans, start, end = reals
        for at, n in _groups(b):
            pos = offs[at][:, None] + np.arange(n)
            path, _ = viterbi(whole[pos], *ints[1:])
            z = log_partition(real[pos], trans, start, end)
            gold = np.take_along_axis(real[pos], path[:, :, None], 2).sum((1, 2)) + start[path[:, 0]] + end[path[:, -1]] + trans[path[:, :-1], path[:, 1:]].sum(1)
            for i, j in enumerate(at):
                out[j], score[j] = [labels[y] for y in path[i]], (gold[i] - z[i]) / n
        return pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("table_id"), b.column("fold"), pa.array(out, pa.list_(pa.string())), pa.array(score)], names=["doc_id", "table_id", "fold", "labels", "mean_logprob"])

    return _weighed(seqs, models, give, "doc_id long, table_id long, fold int, labels array<string>, mean_logprob double")


def marginals(seqs: DataFrame, models: dict[int, CrfModel]) -> DataFrame:
    """(table_id, fold, log_z, row_no, p): log of the partition function of each table and the labels' probabilities of each row."""

    def give(b, model):
        _, _, reals = model
        parts, offs = _parts(b), np.concatenate([[0], np.cumsum(np.array(b.column("n")))])
        e = _emissions(parts, reals[0])
        table, p, log_z = np.repeat(np.arange(b.num_rows), np.diff(offs)), np.zeros_like(e), np.zeros(len(e))
        for at, n in _groups(b):
            pos = offs[at][:, None] + np.arange(n)
            z, marg, _ = forward_backward(e[pos], *reals[1:])
            p[pos], log_z[pos] = marg, z[:, None]
        place = np.arange(len(e)) - offs[table]
        return pa.RecordBatch.from_arrays([b.column("table_id").take(pa.array(table)), b.column("fold").take(pa.array(table)), pa.array(log_z), pa.array(place.astype(np.int32)), pa.array(p.tolist(), pa.list_(pa.float64()))], names=["table_id", "fold", "log_z", "row_no", "p"])

    return _weighed(seqs, models, give, "table_id long, fold int, log_z double, row_no int, p array<double>")


def emissions(feats: DataFrame, model: CrfModel) -> DataFrame:
    """(table_id, row_no, e) in the model's fixed-point units, row by row and without an exchange: input of ``decode_blocks`` for tables of any length."""
    sent = feats.sparkSession.sparkContext.broadcast(model.integers()[0].astype(float))

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            sizes = pc.list_value_length(b.column("ids")).to_numpy(zero_copy_only=False).astype(np.int64)
            e = _emissions((sizes, _flat(b, "ids").astype(np.int64), _flat(b, "vals")), sent.value)
            yield pa.RecordBatch.from_arrays([b.column("table_id"), b.column("row_no"), pa.array(np.rint(e).astype(np.int64).tolist(), pa.list_(pa.int64()))], names=["table_id", "row_no", "e"])

    return numbered(feats, model.vocab, model.labels).mapInArrow(run, "table_id long, row_no int, e array<bigint>")


def decode_tall(feats: DataFrame, model: CrfModel, block: int = 4096) -> DataFrame:
    """(table_id, row_no, assigned) by the block decoder: no task holds more than a block of a table."""
    ints = model.integers()
    return decode_blocks(emissions(feats, model), *ints[1:], model.labels, block)


def native_path(emissions: Column, trans: list[list[int]], start: list[int], end: list[int], labels: list[str]) -> Column:
    """Best path text of an array<array<bigint>> of emissions, for tables of up to 512 rows, without Python."""
    k = len(labels)
    first = F.struct(*[F.struct((F.try_element_at(F.element_at(emissions, 1), F.lit(j + 1)) + start[j]).alias("s"), F.lit(labels[j]).alias("p")).alias(f"c{j}") for j in range(k)])

    def best(acc, j, extra):
        expr = None
        score = lambda i: acc[f"c{i}"]["s"] + extra(i, j)
        top = F.greatest(*[score(i) for i in range(k)])
        for i in range(k):
            got = F.struct(top.alias("s"), acc[f"c{i}"]["p"].alias("p"))
            expr = F.when(score(i) == top, got) if expr is None else expr.when(score(i) == top, got)
        return expr

    def step(acc, e):
        cells = []
        for j in range(k):
            b = best(acc, j, lambda i, j: trans[i][j])
            cells.append(F.struct((b["s"] + F.element_at(e, j + 1)).alias("s"), F.concat(b["p"], F.lit(labels[j])).alias("p")).alias(f"c{j}"))
        return F.struct(*cells)

    return F.aggregate(F.slice(emissions, 2, F.size(emissions)), first, step, lambda acc: best(acc, 0, lambda i, j: end[i])["p"])


def decode_blocks(rows: DataFrame, trans, start, end, labels: list[str], block: int = 4096) -> DataFrame:
    """Best paths of tables of any length, from rows (table_id, row_no from 0 without gaps, e array<bigint>).

    Each block of rows becomes one max-plus matrix; a table's matrices, few and small, fix the labels at
    its block edges; then every block is decoded alone. No task holds more rows than a block, so one table
    may hold most rows. Ties go to the lower label, as in the other decoders.
    """
    trans, start, end = (np.asarray(x, np.int64) for x in (trans, start, end))
    k = len(labels)
    cut = rows.select("table_id", "row_no", "e", (F.col("row_no") / block).cast("long").alias("block"))

    def product(key, part):
        part = part.sort_by("row_no")
        e = np.array(part.column("e").to_pylist(), np.int64)
        p = np.broadcast_to(start + e[0], (k, k)) if key[1].as_py() == 0 else trans + e[0]
        for x in e[1:]:
            p = (p[:, :, None] + trans[None]).max(1) + x
        return pa.table({"table_id": [key[0].as_py()], "block": [key[1].as_py()], "p": [p.ravel().tolist()]})

    def edges(key, part):
        part = part.sort_by("block")
        ps = [np.array(x, np.int64).reshape(k, k) for x in part.column("p").to_pylist()]
        best = [ps[0][0]]
        for p in ps[1:]:
            best.append((best[-1][:, None] + p).max(0))
        last = [int((best[-1] + end).argmax())]
        for i in range(len(ps) - 1, 0, -1):
            last.append(int((best[i - 1] + ps[i][:, last[-1]]).argmax()))
        last = last[::-1]
        return pa.table({"table_id": pa.array([key[0].as_py()] * len(ps), pa.int64()), "block": part.column("block"), "before": pa.array([-1, *last[:-1]], pa.int64()), "last": pa.array(last, pa.int64())})

    def inside(key, part, edge):
        part = part.sort_by("row_no")
        e = np.array(part.column("e").to_pylist(), np.int64)
        before, last = edge.column("before")[0].as_py(), edge.column("last")[0].as_py()
        only = np.full(k, np.iinfo(np.int64).min // 4)
        only[last] = 0
        path = viterbi(e[None], trans, start if before < 0 else trans[before], only)[0][0]
        return pa.table({"table_id": part.column("table_id"), "row_no": part.column("row_no"), "assigned": [labels[i] for i in path]})

    ids = cut.schema["table_id"].dataType.simpleString(), cut.schema["row_no"].dataType.simpleString()
    ps = cut.groupBy("table_id", "block").applyInArrow(product, f"table_id {ids[0]}, block long, p array<bigint>")
    fixed = ps.groupBy("table_id").applyInArrow(edges, f"table_id {ids[0]}, block long, before long, last long")
    return cut.groupBy("table_id", "block").cogroup(fixed.groupBy("table_id", "block")).applyInArrow(inside, f"table_id {ids[0]}, row_no {ids[1]}, assigned string")
