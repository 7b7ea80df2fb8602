"""Token counts by a two-tier lookup on the map side.

A byte-level BPE never merges across pre-tokens, so a text's count is the sum over its pre-tokens. Tier one is a
broadcast table of frequent pre-tokens and their lengths; tier two is each worker's cache, filled by encoding what the
table misses. Pre-tokens are never shuffled: each task hands on one summary of bounded size, a few tasks merge those, and
the driver merges what they found into the table, which affects speed, never results.
"""

from __future__ import annotations

import json
import uuid
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import text_or_empty

#: Entries of the broadcast table, and the longest pre-token in it: at most 65,536 * (64 bytes + overhead).
TABLE_ENTRIES = 65_536
LONGEST_ENTRY = 64
#: A task's summary: pre-tokens kept while counting (lossy counting prunes beyond it) and handed on; tasks that merge.
SUMMARY_WORK, SUMMARY_OUT, MERGERS = 300_000, 20_000, 16
#: Entries of a worker's cache of misses.
CACHE_ENTRIES = 400_000
#: Characters from which pre-tokens are counted one by one, not listed.
LONG_TEXT = 1_000_000

# Fixed value: the public pre-token pattern of the byte-level vocabularies.
PRE_TOKENS = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"

_worker: dict = {}


def tokenizer_path(name: str = "byte_bpe_50k.json") -> str:
    from ruleloom import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _library(path: str):
    """The library's tokenizer, its special strings and the pre-token matcher; once per worker process."""
    if path not in _worker:
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        import regex
        from tokenizers import Tokenizer

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        pre = spec.get("pre_tokenizer") or {}
        if spec.get("normalizer") or pre.get("type") != "ByteLevel" or pre.get("add_prefix_space") or not pre.get("use_regex", True):
            raise ValueError("the two-tier lookup needs a byte-level BPE without a normalizer or prefix space")
        if any(t["single_word"] or t["lstrip"] or t["rstrip"] for t in spec["added_tokens"]):
            raise ValueError("added tokens that take in their surroundings are not supported")
        special = [t["content"] for t in spec["added_tokens"]]
        cut = regex.compile("|".join(map(regex.escape, sorted(special, key=len, reverse=True)))) if special else None
        _worker[path] = (Tokenizer.from_file(path), special, cut, regex.compile(PRE_TOKENS))
    return _worker[path]


class PieceLengths(dict):
    """Pre-token -> number of tokens; encodes what is missing and remembers a bounded number of them."""

    def __init__(self, known: dict[str, int], path: str):
        super().__init__(known)
        self.encode = _library(path)[0].encode
        self.room = CACHE_ENTRIES

    def __missing__(self, piece: str) -> int:
        n = len(self.encode(piece, add_special_tokens=False).ids)
        if self.room > 0 and len(piece) <= LONGEST_ENTRY:
            self.room -= 1
            self[piece] = n
        return n


def _plain_parts(text: str, special: list[str], cut) -> tuple[list[str], int]:
    """What stands between special strings, and how many of those there are: each is one token."""
    if not any(s in text for s in special):
        return [text], 0
    parts = cut.split(text)
    return parts, len(parts) - 1


class SameClasses(set):
    """Characters that this process's matcher and the library put in the same classes; their Unicode versions differ."""

    def __init__(self, path: str):
        super().__init__()
        self.other: set[str] = set()
        tokenizer, _, _, self.pieces = _library(path)
        self.library = tokenizer.pre_tokenizer.pre_tokenize_str

    def cover(self, text: str) -> bool:
        if text.isascii():
            return True
        for ch in set(text).difference(self):
            probe = f"a{ch}1{ch}!{ch} b"
            alike = [m.span() for m in self.pieces.finditer(probe)] == [tuple(x) for _, x in self.library(probe)]
            (self if alike else self.other).add(ch)
        return not self.other or self.other.isdisjoint(text)


def count_tokens(text: str, lengths: PieceLengths, path: str) -> int:
    tokenizer, special, cut, pieces = _library(path)
    parts, n = _plain_parts(text, special, cut)
    look = lengths.__getitem__
    if (path, "classes") not in _worker:
        _worker[path, "classes"] = SameClasses(path)
    classes = _worker[path, "classes"]
    if not classes.cover(text):
        return n + sum(len(tokenizer.encode(part, add_special_tokens=False).ids) for part in parts)
    for part in parts:
        if len(part) < LONG_TEXT:
            n += sum(map(look, pieces.findall(part)))
        else:
            n += sum(look(m.group()) for m in pieces.finditer(part))
    return n


def _texts(batch: pa.RecordBatch, column: str) -> Iterator[str]:
    return (x.as_py() or "" for x in batch.column(column))


def _summary(seen: Counter[str], most: int) -> pa.RecordBatch:
    """One row: the most frequent pre-tokens and their counts, those that come once left out."""
    best = [(k, v) for k, v in seen.most_common(most) if v > 1 and len(k) <= LONGEST_ENTRY]
    pieces = pa.array([[k for k, _ in best]], pa.list_(pa.string()))
    return pa.RecordBatch.from_arrays([pieces, pa.array([[v for _, v in best]], pa.list_(pa.int64()))], ["pieces", "n"])


def _pruned(seen: Counter[str], most: int) -> Counter[str]:
    """seen without its rarest pre-tokens, once there are too many."""
    floor = 1
    while len(seen) > most:
        floor *= 2
        seen = Counter({k: v for k, v in seen.items() if v >= floor})
    return seen


class Table:
    """Pre-tokens and their lengths in tokens: one run of bytes, where each ends, and a number for each."""

    def __init__(self, known: dict[str, int]):
        coded = [k.encode() for k in known]
        self.text = b"".join(coded)
        self.ends = np.cumsum([len(c) for c in coded], dtype=np.int32) if coded else np.zeros(0, dtype=np.int32)
        self.lengths = np.array(list(known.values()), dtype=np.uint16)

    def unpacked(self) -> dict[str, int]:
        at, out = 0, {}
        for end, n in zip(self.ends.tolist(), self.lengths.tolist(), strict=True):
            out[self.text[at:end].decode()] = n
            at = end
        return out


def frequent_pieces(docs: DataFrame, text: str, path: str) -> dict[str, int]:
    """The most frequent pre-tokens of all texts with their token counts; at most TABLE_ENTRIES of them. What travels is
    one summary row of each task."""

    def summarise(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        _, special, cut, pieces = _library(path)
        seen: Counter[str] = Counter()
        for batch in batches:
            for t in _texts(batch, "t"):
                for part in _plain_parts(t, special, cut)[0]:
                    if len(part) < LONG_TEXT:
                        seen.update(pieces.findall(part))
                    else:
                        for m in pieces.finditer(part):
                            seen[m.group()] += 1
                            if len(seen) > 2 * SUMMARY_WORK:
                                seen = _pruned(seen, SUMMARY_WORK)
                    if len(seen) > SUMMARY_WORK:
                        seen = _pruned(seen, SUMMARY_WORK)
        yield _summary(seen, SUMMARY_OUT)

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter[str] = Counter()
        for batch in batches:
            for names, counts in zip(batch.column("pieces"), batch.column("n"), strict=True):
                for k, v in zip(names.as_py(), counts.as_py(), strict=True):
                    seen[k] += v
                if len(seen) > SUMMARY_WORK:
                    seen = _pruned(seen, SUMMARY_WORK)
        yield _summary(seen, TABLE_ENTRIES)

    shape = "pieces array<string>, n array<long>"
    summaries = docs.select(text_or_empty(text).alias("t")).mapInArrow(summarise, shape)
    total: Counter[str] = Counter()
    for row in summaries.repartition(MERGERS).mapInArrow(merge, shape).toLocalIterator():
        for k, v in zip(row.pieces, row.n, strict=True):
            total[k] += v
    found = sorted(total, key=lambda k: (-total[k], k))[:TABLE_ENTRIES]
    coded = _library(path)[0].encode_batch(found, add_special_tokens=False)
    return {piece: len(c.ids) for piece, c in zip(found, coded, strict=True)}


def with_token_counts(docs: DataFrame, text: str = "text", out: str = "n_tokens", path: str | None = None) -> DataFrame:
    """Adds the number of tokens of each text: 0 for null and empty texts, whole texts of any length.

    Rows are neither moved nor merged; other columns pass through whatever their names are.
    """
    path = path or tokenizer_path()
    known = docs.sparkSession.sparkContext.broadcast(Table(frequent_pieces(docs, text, path)))
    tag = uuid.uuid4().hex

    @F.pandas_udf("long")
    def count(texts):
        if _worker.get("tag") != tag:
            _worker["tag"], _worker["lengths"] = tag, PieceLengths(known.value.unpacked(), path)
        lengths = _worker["lengths"]
        return texts.map(lambda t: count_tokens(t, lengths, path) if t else 0).astype("int64")

    return docs.withColumn(out, count(F.col(text)))


def token_counts(docs: DataFrame, path: str | None = None, limit: int = 1024) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit for each row; a null text counts as an empty one."""
    rows = docs.select("doc_id", text_or_empty().alias("text"))
    counted = with_token_counts(rows, path=path)
    return counted.select(
        "doc_id",
        F.octet_length("text").cast("long").alias("n_bytes"),
        "n_tokens",
        (F.col("n_tokens") > limit).alias("over_limit"),
    )
