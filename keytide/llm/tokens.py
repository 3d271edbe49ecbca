"""Token counts of whole texts, huge ones in overlapping chunks that are spliced where both encodings provably agree.

A byte-level BPE first cuts a text into words from left to right, and where a word starts depends on the text after that
place only. So once two encodings have a word with the same start and the same ids, which lies clear of the end of the first
chunk (further than any look-ahead or special string reaches), they agree from there on, and the second chunk's tokens replace
the first's. If an overlap has no such word, it is doubled, at last up to the whole first chunk.

Other texts are counted word by word where that is sure to agree: their words are cut by the tokenizer's own pattern and each distinct
word is encoded once. Texts with signs on which two Unicode tables could differ, or with special strings, go to the library whole.

Defined cases: null counts as empty (0 tokens); ids may repeat or be null; an empty table gives an empty result.
"""

from __future__ import annotations

import functools
import json
import os
import re
from collections.abc import Iterator

import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

#: Characters of a chunk, and by which chunks overlap at first.
CHUNK, OVERLAP = 32_768, 512
#: A boundary counts as settled when it lies so many characters before a chunk's end: more than any special string or look-ahead.
CLEAR = 64
#: Texts go to the tokenizer in groups of about so many characters.
GROUP = 1_000_000


# Fixed value: the word pattern of byte-level BPE tokenizers of this kind.
WORDS = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+")
#: Signs other than printable ASCII, tab, line ends and Latin letters.
UNSURE = re.compile("[^\t\n\r\x20-\x7e\u00c0-\u024f]")
#: Distinct words a worker remembers.
REMEMBERED = 400_000


@functools.lru_cache(2)
def loaded(path: str):
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    return Tokenizer.from_file(path)


class Counter:
    """Token counts of short texts."""

    def __init__(self, tokenizer):
        self.tokenizer, self.known = tokenizer, {}
        made = json.loads(tokenizer.to_str())
        before = made["pre_tokenizer"] or {}
        self.special = [x["content"] for x in made["added_tokens"]]
        self.by_word = made["normalizer"] is None and before.get("type") == "ByteLevel" and before.get("use_regex", True) and not before.get("add_prefix_space")

    def counts(self, texts: list[str]) -> list[int]:
        out, whole, words = [0] * len(texts), [], {}
        for i, t in enumerate(texts):
            if self.by_word and not UNSURE.search(t) and not any(s in t for s in self.special):
                words[i] = WORDS.findall(t)
            else:
                whole.append(i)
        for i, e in zip(whole, self.tokenizer.encode_batch_fast([texts[i] for i in whole], add_special_tokens=False)):
            out[i] = len(e.ids)
        if len(self.known) > REMEMBERED:
            self.known.clear()
        new = [*{w for ws in words.values() for w in ws}.difference(self.known)]
        self.known.update((w, len(e.ids)) for w, e in zip(new, self.tokenizer.encode_batch_fast(new, add_special_tokens=False)))
        for i, ws in words.items():
            out[i] = sum(map(self.known.__getitem__, ws))
        return out


def word_starts(encoding) -> dict[int, tuple[int, tuple[int, ...]]]:
    """Start of each word -> the index of its first token, and its ids."""
    out, ids, marks, places = {}, encoding.ids, encoding.word_ids, encoding.offsets
    first = 0
    for i in range(1, len(ids) + 1):
        if i == len(ids) or marks[i] != marks[first] or marks[i] is None:
            if places[first][0] not in out:
                out[places[first][0]] = (first, tuple(ids[first:i]))
            first = i
    return out


def encode_long(tokenizer, text: str, chunk: int = CHUNK, overlap: int = OVERLAP) -> list[int]:
    """The ids of the whole text, by chunks."""
    start, end = 0, min(chunk, len(text))
    now = tokenizer.encode(text[start:end], add_special_tokens=False)
    took, done = 0, []  # tokens of `now` before `took` are in `done` or replaced
    while end < len(text):
        words, back = word_starts(now), overlap
        while True:
            begin = max(start, end - back)
            if begin == start:  # nothing to splice at: one chunk over both
                end = min(len(text), end + max(chunk, end - start))
                keep = now.ids[:took]
                now = tokenizer.encode(text[start:end], add_special_tokens=False)
                if now.ids[:took] != keep:  # a boundary moved after all
                    return tokenizer.encode(text, add_special_tokens=False).ids
                break
            stop = min(len(text), begin + max(chunk, 2 * back))
            after = tokenizer.encode(text[begin:stop], add_special_tokens=False)
            others = word_starts(after)
            both = [(p, i, others[p - begin + start]) for p, (i, ids) in ((p, w) for p, w in words.items()) if i >= took and CLEAR <= p - (begin - start) and p <= end - start - CLEAR and (p - begin + start) in others and others[p - begin + start][1] == ids]
            both = [x for x in both if x[2][0] > 0]
            if both:
                _, at, (first, _) = both[len(both) // 2]
                done += now.ids[took:at]
                now, took, start, end = after, first, begin, stop
                break
            back *= 2
    return done + now.ids[took:]


def counted(docs: DataFrame, path: str, keep: list[str], text: str = "text", chunk: int = CHUNK, overlap: int = OVERLAP) -> DataFrame:
    """The columns `keep` of every row, n_bytes and n_tokens."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = loaded(path)
        counter = Counter(tokenizer)
        for batch in batches:
            texts = [t.as_py() or "" for t in batch.column(batch.num_columns - 1)]
            counts, group, size = [0] * len(texts), [], 0

            def flush() -> None:
                for i, n in zip(group, counter.counts([texts[i] for i in group])):
                    counts[i] = n

            for i, t in enumerate(texts):
                if len(t) > chunk:
                    counts[i] = len(encode_long(tokenizer, t, chunk, overlap))
                elif t:
                    group.append(i)
                    size += len(t)
                    if size > GROUP:
                        flush()
                        group, size = [], 0
            flush()
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array([len(t.encode()) for t in texts], pa.int64()), pa.array(counts, pa.int64())], names=[*batch.schema.names[:-1], "n_bytes", "n_tokens"])

    picked = docs.select(*(docs[c].alias(f"k{i}") for i, c in enumerate(keep)), docs[text].alias("t"))
    kinds = "".join(f"k{i} {docs.schema[c].dataType.simpleString()}, " for i, c in enumerate(keep))
    out = picked.mapInArrow(run, f"{kinds}n_bytes long, n_tokens long")
    return out.select(*(F.col(f"k{i}").alias(c) for i, c in enumerate(keep)), "n_bytes", "n_tokens")


def query(spark: SparkSession, sf_dir: str, path: str | None = None) -> DataFrame:
    from keytide import _tokenizer_assets

    out = counted(table(spark, sf_dir, "documents"), path or _tokenizer_assets.path("byte_bpe_50k.json"), ["doc_id"])
    return out.withColumn("over_limit", F.col("n_tokens") > 1024)
