"""Byte-pair encoding and decoding with a given vocabulary, by batched numpy merge rounds.

The distinct words of a batch that no earlier batch had are encoded together: their symbols
lie in one flat array, each round looks up all neighbouring pairs by binary search in the
sorted pair keys, takes the lowest rank of every word and merges it wherever it stands in that
word. Words that have no pair left leave the array.

Texts are split by the vocabulary's pattern. Characters whose class differs between versions of
Unicode are left to the tokenizer's own splitter, so that splits agree everywhere. Strings of
added tokens in a text become these tokens.

Defined results: a null text is an empty one and has no tokens; every row is encoded alone, so
repeated rows agree; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import json
import re
from collections.abc import Iterator

import numpy as np
import regex
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .arrowio import append_columns

#: Fixed: the pattern that byte-level pre-tokenizers of this family use.
PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
#: Scripts whose character classes are settled; any other character sends its text to the tokenizer's splitter.
SETTLED = re.compile("[^\x00-ɏΑ-ΡΣ-ϿЀ-ԯ‐-⁞€ぁ-ゖァ-ヺ一-龥가-힣]")
#: Words that a worker remembers before it starts anew; it keeps the last fill beside the new one.
REMEMBERED = 120_000
#: Characters of text whose new words are merged together.
TOGETHER = 1_500_000


def byte_alphabet() -> dict[str, int]:
    """The printable stand-ins of byte-level vocabularies: printable Latin-1 stays, the rest follows from 256 on."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


class Codec:
    """Vocabulary and merges of a tokenizer file, as arrays."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        stand = byte_alphabet()
        vocab = spec["model"]["vocab"]
        self.token_bytes = {i: bytes(stand[c] for c in t) for t, i in vocab.items()}
        self.added = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        self.token_bytes |= {i: t.encode() for t, i in self.added.items()}
        self.first = np.array([vocab[c] for c, _ in sorted(stand.items(), key=lambda x: x[1])], np.int64)
        pairs = [m if isinstance(m, list) else m.split(" ") for m in spec["model"]["merges"]]
        key = np.array([vocab[a] << 32 | vocab[b] for a, b in pairs], np.int64)
        order = np.argsort(key)
        self.keys, self.ranks = key[order], order
        self.made = np.array([vocab[a + b] for a, b in pairs], np.int64)
        every = np.arange(1 << 16)
        self.byte_ranks = self.rank_of(self.first[every >> 8], self.first[every & 255])
        self.pattern = regex.compile(PATTERN)
        self.special = re.compile("(" + "|".join(map(re.escape, sorted(self.added, key=len, reverse=True))) + ")") if self.added else None
        self.path, self._own = path, None
        self.seen: dict[str, tuple[int, str, bytes]] = {}
        self.older = dict(self.seen)

    def splitter(self, text: str) -> list[str]:
        if not SETTLED.search(text):
            return self.pattern.findall(text)
        if self._own is None:
            from tokenizers import Tokenizer

            self._own = Tokenizer.from_file(self.path).pre_tokenizer
        return [text[i:j] for _, (i, j) in self._own.pre_tokenize_str(text)]

    def split(self, text: str) -> list[str]:
        """Words and, as they stand, strings of added tokens."""
        if self.special is None or not self.special.search(text):
            return self.splitter(text)
        out = []
        for k, part in enumerate(self.special.split(text)):
            out += [part] if k % 2 else self.splitter(part) if part else []
        return out

    def rank_of(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Ranks of symbol pairs by binary search in the sorted pair keys; pairs without a merge rank last."""
        pair = left << 32 | right
        at = np.minimum(np.searchsorted(self.keys, pair), len(self.keys) - 1)
        return np.where(self.keys[at] == pair, self.ranks[at], len(self.ranks))

    def merge(self, words: list[bytes]) -> list[tuple[int, ...]]:
        """Token ids of each word. A round merges the lowest pair of every word and looks up only pairs that are new."""
        size = np.fromiter(map(len, words), np.int64, len(words))
        raw = np.frombuffer(b"".join(words), np.uint8)
        word = np.repeat(np.arange(len(words)), size)
        sym, far = self.first[raw], len(self.ranks)
        rank = np.full(len(sym), far)
        if len(sym) > 1:
            rank[:-1] = np.where(word[1:] == word[:-1], self.byte_ranks[raw[:-1].astype(np.int64) << 8 | raw[1:]], far)
        done_sym, done_word = [], []
        while len(sym):
            starts = np.flatnonzero(np.concatenate([[True], word[1:] != word[:-1]]))
            low = np.repeat(np.minimum.reduceat(rank, starts), np.diff(np.append(starts, len(word))))
            live = low < far
            if not live.all():
                done_sym.append(sym[~live])
                done_word.append(word[~live])
                sym, word, rank, low = sym[live], word[live], rank[live], low[live]
            run = np.flatnonzero(rank == low)
            if not len(run):
                break
            # of neighbours that overlap, every second one from the left merges
            lead = np.concatenate([[True], run[1:] - run[:-1] != 1])
            if not lead.all():
                run = run[(run - np.maximum.accumulate(np.where(lead, run, 0))) % 2 == 0]
            sym[run] = self.made[rank[run]]
            stay = np.ones(len(sym), bool)
            stay[run + 1] = False
            sym, word, rank = sym[stay], word[stay], rank[stay]
            at = run - np.arange(len(run))
            for new in (at, at[at > 0] - 1):
                last = np.minimum(new + 1, len(sym) - 1)
                rank[new] = np.where((last > new) & (word[last] == word[new]), self.rank_of(sym[new], sym[last]), far)
        if not done_sym:
            return [() for _ in words]
        sym, word = np.concatenate(done_sym), np.concatenate(done_word)
        flat = sym[np.argsort(word, kind="stable")].tolist()
        ends = np.cumsum(np.bincount(word, minlength=len(words))).tolist()
        return [tuple(flat[i:j]) for i, j in zip([0, *ends], ends)]

    def learn(self, words: set[str]) -> None:
        """Have all words in ``seen``; those of the last two fills are remembered."""
        if len(self.seen) > REMEMBERED:
            self.older, self.seen = self.seen, {}
        missing = words.difference(self.seen)
        new = []
        for w in missing:
            known = self.older.get(w)
            if known is None:
                new.append(w)
            else:
                self.seen[w] = known
        plain = [w for w in new if w not in self.added]
        for w, ids in zip(plain, self.merge([w.encode() for w in plain]) if plain else [], strict=True):
            self._remember(w, ids)
        for w in new:
            if w in self.added:
                self._remember(w, (self.added[w],))

    def _remember(self, w: str, ids: tuple[int, ...]) -> None:
        self.seen[w] = (len(ids), ",".join(map(str, ids)), b"".join(map(self.token_bytes.__getitem__, ids)))

    def encoded(self, texts: list[str | None]) -> Iterator[list[tuple[int, str, bytes]]]:
        """The words of each text with their tokens; the new words of about ``TOGETHER`` characters are merged together."""
        held, size = [], 0
        for k, text in enumerate(texts):
            held.append(self.split(text or ""))
            size += len(text or "")
            if size >= TOGETHER or k == len(texts) - 1:
                self.learn(set().union(*held))
                for ws in held:
                    yield list(map(self.seen.__getitem__, ws))
                held, size = [], 0

    def encode(self, text: str | None) -> list[int]:
        return [int(i) for w in next(self.encoded([text])) for i in w[1].split(",")]

    def decode(self, ids) -> str:
        return b"".join(map(self.token_bytes.__getitem__, ids)).decode("utf-8", errors="replace")

    def digests(self, texts: list[str | None]) -> Iterator[tuple[int, str, str, str]]:
        """Number of tokens, digest of the ids, digest of the decoded text and the ids, joined by commas, of each text."""
        for found in self.encoded(texts):
            n, ids, raw = zip(*found) if found else ((), (), ())
            ids = ",".join(ids)
            back = b"".join(raw).decode("utf-8", errors="replace").encode()
            yield sum(n), hashlib.sha256(ids.encode()).hexdigest(), hashlib.sha256(back).hexdigest(), ids


_CODECS: dict[str, Codec] = {}


def codec(path: str) -> Codec:
    """One codec for each file and Python worker."""
    if path not in _CODECS:
        _CODECS[path] = Codec(path)
    return _CODECS[path]


def default_path() -> str:
    from rowsense import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


DIGESTS = [T.StructField("n_tokens", T.LongType()), T.StructField("ids_sha256", T.StringType()), T.StructField("decoded_sha256", T.StringType())]
IDS = T.StructField("token_ids", T.ArrayType(T.IntegerType(), False))


def encode_column(docs: DataFrame, path: str | None = None, ids: bool = True) -> DataFrame:
    """docs with n_tokens, digests of ids and decoded text and, if asked, the ids. Columns of these names are replaced."""
    path = path or default_path()

    def make():
        c = codec(path)

        def fn(texts):
            rows = [r if ids else r[:3] for r in c.digests(texts)]
            cols = [[r[k] for r in rows] for k in range(3)]
            return [*cols, [np.fromstring(r[3], np.int32, sep=",") if r[3] else np.zeros(0, np.int32) for r in rows]] if ids else cols

        return fn

    return append_columns(docs, ["text"], make, T.StructType([*DIGESTS, *[IDS] * ids]))


def op7_bpe(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return encode_column(docs, ids=False).select("doc_id", "n_tokens", "ids_sha256", "decoded_sha256")


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Last pipeline stage: token ids of every text, in the text's place.

    Null and empty texts have no ids; repeated rows and null ids are rows like any other; an empty table stays empty.
    """
    return encode_column(docs).drop("text")
