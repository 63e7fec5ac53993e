"""Sequential covering: ordered threshold conjunctions learned on the driver from a bounded matrix.

Used by the row-wise header baseline and by any caller with labelled statistics. The
matrix is what an aggregation or a bounded sample brings to the driver; scans never
depend on the number of rules. Rules leave as ordered ``CASE WHEN`` columns.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Literal:
    feature: str
    op: str  # "<=" or ">"
    cut: float

    def holds(self, x: np.ndarray, names: list[str]) -> np.ndarray:
        v = x[:, names.index(self.feature)]
        return v <= self.cut if self.op == "<=" else v > self.cut

    def column(self, columns: dict[str, Column]) -> Column:
        c = columns[self.feature]
        return c <= F.lit(self.cut) if self.op == "<=" else c > F.lit(self.cut)


@dataclass(frozen=True)
class Rule:
    literals: tuple[Literal, ...]
    label: str

    def holds(self, x: np.ndarray, names: list[str]) -> np.ndarray:
        out = np.ones(len(x), bool)
        for lit in self.literals:
            out &= lit.holds(x, names)
        return out

    def __str__(self) -> str:
        return " and ".join(f"{p.feature} {p.op} {p.cut:.6g}" for p in self.literals) + f" -> {self.label}"


@dataclass
class RuleList:
    names: list[str]
    default: str
    rules: list[Rule] = field(default_factory=list)

    def predict(self, x: np.ndarray) -> np.ndarray:
        out = np.full(len(x), self.default, dtype=object)
        left = np.ones(len(x), bool)
        for r in self.rules:
            hit = left & r.holds(x, self.names)
            out[hit] = r.label
            left &= ~hit
        return out

    def column(self, columns: dict[str, Column] | None = None) -> Column:
        """One ordered conditional expression; a row with a null statistic meets no rule that uses it."""
        columns = columns or {n: F.col(n) for n in self.names}
        expr = None
        for r in self.rules:
            cond = F.lit(True)
            for p in r.literals:
                cond = cond & p.column(columns)
            expr = F.when(cond, r.label) if expr is None else expr.when(cond, r.label)
        return F.lit(self.default) if expr is None else expr.otherwise(self.default)


def _cuts(v: np.ndarray, most: int) -> np.ndarray:
    u = np.unique(v)
    if len(u) < 2:
        return u[:0]
    mids = (u[1:] + u[:-1]) / 2
    return mids if len(mids) <= most else np.unique(np.quantile(v, np.linspace(0, 1, most + 2)[1:-1], method="nearest"))


def _grow(x, pos, w, names, max_literals, max_cuts):
    """Add the literal of best information gain (weight kept times rise in log-precision) until pure."""
    live, lits = np.ones(len(x), bool), []
    while len(lits) < max_literals:
        p0, n0 = w[live & pos].sum(), w[live & ~pos].sum()
        if n0 <= 0 or p0 <= 0:
            break
        best, pick, base = 1e-9, None, np.log2(p0 / (p0 + n0))
        for k, name in enumerate(names):
            v = x[live, k]
            cuts = _cuts(v, max_cuts)
            if not len(cuts):
                continue
            order = np.argsort(v, kind="stable")
            at = np.searchsorted(v[order], cuts, side="right")
            wp = np.concatenate([[0], np.cumsum((w * pos)[live][order])])
            wn = np.concatenate([[0], np.cumsum((w * ~pos)[live][order])])
            for op, p, n in (("<=", wp[at], wn[at]), (">", p0 - wp[at], n0 - wn[at])):
                with np.errstate(divide="ignore", invalid="ignore"):
                    gain = np.where(p > 0, p * (np.log2(p / (p + n)) - base), -np.inf)
                i = int(np.argmax(gain))
                if gain[i] > best:
                    best, pick = gain[i], Literal(name, op, float(cuts[i]))
        if pick is None:
            break
        lits.append(pick)
        live &= pick.holds(x, names)
    return lits


def _prune(lits, x, pos, w, names):
    """Drop trailing literals while held-out (p - n) / (p + n) does not fall."""

    def worth(ls):
        hit = Rule(tuple(ls), "").holds(x, names)
        p, n = w[hit & pos].sum(), w[hit & ~pos].sum()
        return ((p - n) / (p + n) if p + n else -1.0), p, n

    best = worth(lits)
    while len(lits) > 1 and (shorter := worth(lits[:-1]))[0] >= best[0]:
        lits, best = lits[:-1], shorter
    return lits, best


def learn(x: np.ndarray, y: np.ndarray, names: list[str], *, weight: np.ndarray | None = None, default: str | None = None, order: list[str] | None = None, max_rules: int = 12, max_literals: int = 4, max_cuts: int = 64, min_precision: float = 0.5, patience: int = 4, seed: int = 7) -> RuleList:
    """Classes from the rarest to the second commonest each get rules; the commonest is the default.

    A rule is grown on two thirds of the rows left, pruned on the other third, and the class is
    closed after ``patience`` rules whose held-out precision was below ``min_precision``. Empty input or one
    class gives a list without rules.
    """
    y = np.asarray(y, dtype=object)
    x = np.asarray(x, float).reshape(len(y), len(names))
    w = np.ones(len(y)) if weight is None else np.asarray(weight, float)
    mass = {c: w[y == c].sum() for c in sorted(set(y))}
    if default is None:
        default = max(mass, key=lambda c: (mass[c], c)) if mass else ""
    out = RuleList(list(names), default)
    rng = np.random.default_rng(seed)
    left = np.ones(len(y), bool)
    for label in order or sorted((c for c in mass if c != default), key=lambda c: (mass[c], c)):
        failed, made = 0, 0
        while failed < patience and made < max_rules:
            idx = np.flatnonzero(left)
            pos = y[idx] == label
            if w[idx][pos].sum() <= 0:
                break
            third = rng.random(len(idx)) < 1 / 3
            if not pos[third].any() or not pos[~third].any():
                third = np.zeros(len(idx), bool)
            grow, test = idx[~third], idx[third] if third.any() else idx
            lits = _grow(x[grow], y[grow] == label, w[grow], names, max_literals, max_cuts)
            if not lits:
                break
            lits, (_, p, n) = _prune(lits, x[test], y[test] == label, w[test], names)
            if p + n <= 0 or p / (p + n) < min_precision:
                failed += 1
                continue
            rule = Rule(tuple(lits), label)
            hit = rule.holds(x, names) & left
            if not hit.any():
                break
            out.rules.append(rule)
            left &= ~hit
            made += 1
    return out
