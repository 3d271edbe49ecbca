"""Quality rules from repetition coverage.

The words of a text are hashed and rolled into n-gram hashes of several lengths in numpy; the measures are the share of
characters that lie inside n-grams found twice or more, and inside lines equal to an earlier line. Two further rules look at
symbol characters and at capitals.

Defined cases: a null or empty text has no words, all counts 0, and fails the base rule; ids may repeat or be null, each row
is judged alone; an empty table gives an empty result; other columns are not read (`profiled`) or kept (`accepted`).
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import asdict, dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import WORD_RE, small_batches, table

SYMBOLS = "#*$%&|<>"
BASE_WINDOW = 8
MULTIPLIER = np.uint64(0x9E3779B97F4A7C15)


@dataclass(frozen=True)
class Limits:
    """A text is rejected above any of these shares."""

    ngrams: tuple[int, ...] = (4, 6, 10)
    ngram_share: tuple[float, ...] = (0.40, 0.35, 0.30)
    line_share: float = 0.35
    symbols_per_word: float = 0.25
    capital_words: float = 0.60
    min_words: int = 20
    repeat_percent: int = 30


def rolled(words: np.ndarray, lengths: tuple[int, ...]) -> dict[int, np.ndarray]:
    """Polynomial hashes modulo 2**64 of all n-grams of each length."""
    out, now = {}, words
    for n in range(1, max(lengths) + 1):
        if n > 1:
            if len(now) < 2:
                break
            now = now[:-1] * MULTIPLIER + words[n - 1 :]
        if n in lengths:
            out[n] = now
    return out


def within_repeats(hashes: np.ndarray | None, n: int, words: int) -> np.ndarray | None:
    """Which words lie in an n-gram that occurs twice or more; None if no n-gram does."""
    if hashes is None or len(hashes) < 2:
        return None
    ordered = np.sort(hashes)
    twice = ordered[1:][ordered[1:] == ordered[:-1]]
    if not len(twice):
        return None
    starts = np.flatnonzero(np.isin(hashes, np.unique(twice)))
    edge = np.zeros(words + 1, np.int32)
    np.add.at(edge, starts, 1)
    np.add.at(edge, starts + n, -1)
    return np.cumsum(edge[:-1]) > 0


def measure(text: str | None, limits: Limits = Limits()) -> dict:
    text = text or ""
    words = WORD_RE.findall(text)
    n = len(words)
    sizes = np.fromiter(map(len, words), np.int64, n)
    chars = int(sizes.sum())
    mixed = np.fromiter(map(hash, words), np.int64, n).view(np.uint64)
    mixed = (mixed ^ (mixed >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    rolls = rolled(mixed, tuple({*limits.ngrams, BASE_WINDOW}))
    seen: set[str] = set()
    dup_lines = dup_chars = 0
    for line in text.split("\n"):
        if line in seen:
            dup_lines += 1
            dup_chars += len(line)
        elif WORD_RE.search(line):
            seen.add(line)
    base = within_repeats(rolls.get(BASE_WINDOW), BASE_WINDOW, n)
    repeats = 0 if base is None else int(base.sum())
    shares = []
    for k in limits.ngrams:
        inside = within_repeats(rolls.get(k), k, n)
        shares.append(0.0 if inside is None else float(sizes[inside].sum()) / chars)
    symbols = sum(map(text.count, SYMBOLS))
    failed = n < limits.min_words or 100 * repeats > limits.repeat_percent * n
    bad = (
        any(s > most for s, most in zip(shares, limits.ngram_share))
        or dup_chars > limits.line_share * max(len(text), 1)
        or symbols > limits.symbols_per_word * n
        or sum(map(str.isupper, words)) > limits.capital_words * n
    )
    return {"n_words": n, "word_chars": chars, "n_symbols": symbols, "n_dup_lines": dup_lines, "n_repeat_words": repeats, "base_failed": failed, "kept": not (failed or bad), "ngram_share": max(shares, default=0.0), "line_share": dup_chars / max(len(text), 1)}


SCHEMA = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, ngram_share double, line_share double"


def profiled(docs: DataFrame, keep: list[str], text: str = "text", limits: Limits = Limits()) -> DataFrame:
    """The columns `keep` of every row and its measures."""
    given = asdict(limits)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = Limits(**given)
        for batch in batches:
            rows = [measure(t.as_py(), own) for t in batch.column(batch.num_columns - 1)]
            cols = {k: pa.array([r[k] for r in rows], kind) for k, kind in zip((x.split()[0] for x in SCHEMA.split(", ")), [pa.int64()] * 5 + [pa.bool_()] * 2 + [pa.float64()] * 2)}
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], *cols.values()], names=[*batch.schema.names[:-1], *cols])

    picked = docs.select(*(docs[c].alias(f"k{i}") for i, c in enumerate(keep)), docs[text].alias("t"))
    kinds = ", ".join(f"k{i} {docs.schema[c].dataType.simpleString()}" for i, c in enumerate(keep))
    out = picked.mapInArrow(run, f"{kinds}, {SCHEMA}" if kinds else SCHEMA)
    return out.select(*(F.col(f"k{i}").alias(c) for i, c in enumerate(keep)), *(x.split()[0] for x in SCHEMA.split(", ")))


def accepted(docs: DataFrame, text: str = "text", limits: Limits = Limits()) -> DataFrame:
    """The rows that pass all rules, whole; the text crosses to Python and back in the same stage, without a shuffle."""
    small_batches(docs.sparkSession)
    names = docs.columns
    flat = docs.toDF(*(f"c{i}" for i in range(len(names))))
    at, given = names.index(text), asdict(limits)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = Limits(**given)
        for batch in batches:
            yield batch.filter(pa.array([measure(t.as_py(), own)["kept"] for t in batch.column(at)], pa.bool_()))

    return flat.mapInArrow(run, flat.schema).toDF(*names)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return profiled(table(spark, sf_dir, "documents"), ["doc_id"])
