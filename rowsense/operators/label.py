"""The main use: fit a field to annotated tables, label tables nobody has seen, from any reader.

Cells need table_id, row_no, col_no and text; whatever else a reader gives (spans, styles, tags)
is used, the rest has defaults (``cells.standard``). Unlabelled cells need no ``label``.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

from ..common import materialise
from ..functions import cells as C
from ..model import LABELS
from . import crf


@dataclass
class TableModel:
    """A field with what its features need: encoding and length thresholds."""

    field: crf.CrfModel
    scheme: str
    stats: C.LengthStats
    tags: bool


def row_features(cells: DataFrame, stats: C.LengthStats, scheme: str, tags: bool) -> DataFrame:
    return C.features(C.counts(cells, stats, tags=tags), scheme)


def train(cells: DataFrame, *, scheme: str = "logbin", tags: bool = False, min_count: int = 2, max_iter: int = 15, l2: float = 1.0) -> TableModel:
    """A model of annotated cells (with ``label``)."""
    stats = C.length_stats(cells, None)
    feats = materialise(row_features(cells, stats, scheme, tags), "label-train")
    vocab = crf.vocabulary(feats, min_count)
    return TableModel(crf.fit(crf.sequences(feats, vocab, LABELS), vocab, LABELS, max_iter=max_iter, l2=l2)[0], scheme, stats, tags)


def label(cells: DataFrame, model: TableModel) -> DataFrame:
    """(doc_id, table_id, labels, mean_logprob) of every table: labels top to bottom, and the score of the relational filter."""
    feats = row_features(cells, model.stats, model.scheme, model.tags)
    return crf.decode(crf.sequences(feats, model.field.vocab, LABELS), {-1: model.field}).drop("fold")


def label_tall(cells: DataFrame, model: TableModel, block: int = 4096) -> DataFrame:
    """(table_id, row_no, assigned), for tables too tall for one task."""
    return crf.decode_tall(row_features(cells, model.stats, model.scheme, model.tags), model.field, block)
