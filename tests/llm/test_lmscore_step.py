import time

import numpy as np
import pytest

from rowsense.llm import lmscore


def plain_step(net, ctx, ids, seen):
    """A step by a softmax for each class in turn, each with arrays of its own, and sums of embeddings by segments."""
    e, s, b, cw, cb, ww, wb = net.par
    n, k = len(ids), net.kind[ids]
    x = np.repeat(b[None], n, 0)
    for j, c in enumerate(ctx):
        x += np.take(e, c, 0) * s[j]
    h = np.tanh(x)
    z = h @ cw + cb
    z = np.exp(z - z.max(1, keepdims=True))
    z /= z.sum(1, keepdims=True)
    loss = -np.log(z[np.arange(n), k] + 1e-30).sum()
    z[np.arange(n), k] -= 1
    z /= n
    dh, gw, gb, touched = z @ cw.T, [], [], []
    for rows, lo, hi in net.heads(k):
        w = h[rows] @ ww[lo:hi].T + wb[lo:hi]
        w = np.exp(w - w.max(1, keepdims=True))
        w /= w.sum(1, keepdims=True)
        loss -= np.log(w[np.arange(len(rows)), ids[rows] - lo] + 1e-30).sum()
        w[np.arange(len(rows)), ids[rows] - lo] -= 1
        w /= n
        dh[rows] += w @ ww[lo:hi]
        touched.append(np.arange(lo, hi))
        gw.append(w.T @ h[rows])
        gb.append(w.sum(0))
    dx = dh * (1 - h * h)
    order = np.argsort(ctx.ravel(), kind="stable")
    found, first = np.unique(ctx.ravel()[order], return_index=True)
    ge = np.add.reduceat((dx * s[:, None]).reshape(-1, dx.shape[1])[order], first, 0)
    touched, all_ = np.concatenate(touched), slice(None)
    grads = [(found, ge), (all_, np.stack([np.einsum("nw,nw->w", dx, e[c]) for c in ctx])), (all_, dx.sum(0)), (all_, h.T @ z), (all_, z.sum(0)), (touched, np.concatenate(gw)), (touched, np.concatenate(gb))]
    for p, a, (rows, g) in zip(net.par, seen, grads):
        a[rows] += g * g
        p[rows] -= lmscore.RATE * g / (np.sqrt(a[rows]) + 1e-6)
    return loss / n


def batches(words, number, size):
    rng = np.random.default_rng(3)
    mass = 1 / (np.arange(words) + 2.0)
    vocab = lmscore.Vocabulary([(b"w%d" % i, int(1e6 * m)) for i, m in enumerate(mass)])
    share = np.concatenate([np.full(1 + lmscore.TAIL, 0.35 * mass.sum() / lmscore.TAIL), mass])
    flat = rng.choice(len(vocab.kind), number * size * 2, p=share / share.sum())
    at = rng.permutation(np.arange(lmscore.REACH, len(flat) - lmscore.REACH))[: number * size].reshape(number, size)
    net = lambda: lmscore.Network.fresh(vocab, np.bincount(vocab.kind[flat], minlength=lmscore.KINDS))
    return net, [(lmscore.context(flat, a), flat[a]) for a in at]


@pytest.mark.parametrize("words, size, bound", [(lmscore.HEAD, lmscore.BATCH, 60.0), (300, 40, 60.0), (300, 40, 0.0)])
def test_steps_are_those_of_plain_ones(monkeypatch, words, size, bound):
    """Also where most classes have no row in a batch, and where scores are shifted."""
    monkeypatch.setattr(lmscore, "BOUND", bound)
    fresh, given = batches(words, 6, size)
    nets, seen = [fresh(), fresh()], [[np.zeros_like(p) for p in fresh().par] for _ in range(2)]
    for net in nets:
        net.par = [p.astype(float) for p in net.par]
    seen = [[np.zeros_like(p) for p in net.par] for net in nets]
    for ctx, ids in given:
        assert nets[0].step(ctx, ids, seen[0]) == pytest.approx(plain_step(nets[1], ctx, ids, seen[1]), rel=1e-9)
    for a, b in zip(nets[0].par, nets[1].par):
        assert np.allclose(a, b, rtol=1e-6, atol=1e-7)


def test_a_step_is_faster_than_a_plain_one():
    """By a fifth at least (about half by measurement), as the least of many steps on the same batches."""
    fresh, given = batches(lmscore.HEAD, 12, lmscore.BATCH)
    least = {}
    for _ in range(3):
        for name, step in (("now", lambda net, *a: net.step(*a)), ("plain", plain_step)):
            net = fresh()
            seen = [np.zeros_like(p) for p in net.par]
            for ctx, ids in given:
                at = time.thread_time()
                step(net, ctx, ids, seen)
                least[name] = min(least.get(name, 9.0), time.thread_time() - at)
    assert least["now"] < 0.8 * least["plain"], least
