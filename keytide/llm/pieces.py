"""SentencePiece encoding and decoding as a relational lattice.

Texts are cut into units no piece can cross. Over the distinct units of the corpus, all substrings of bounded length are exploded
and equi-joined to the piece table (broadcast: it has as many rows as the model); the edges found are grouped by unit, and a
higher-order aggregate folds them into the unit's cuts. For unigram models the fold is Viterbi's (`viterbi`). A BPE model, such as
the given one, is not decoded rightly by a best-score path, so for it the fold performs the merges in the model's order
(`merges`). Documents travel once, as compressed blocks, and nothing is stored in between; each block meets the cuts of its own units,
which come by their place in the block's sorted units, and the ids are put together there. Decoding is a look-up of each id's bytes.

Units over 38 characters do not fit the cut mask beside their place; they take the same merges with a heap, in Python, as does any unit whose cuts
have not come (a block that a rerun task deals otherwise). Pieces that stand for themselves (found once per model) need no lattice.
A unit has at most one row a block, so no key of the shuffle by unit is larger than the number of blocks.

Defined cases: null text gives null ids and null on decoding; empty text gives no ids; characters unknown to the model become
bytes; a piece mark in the text is a blank; ids may repeat or be null; an empty table gives an empty result; extra columns are
kept, and one called like a result column gets the suffix `_in`.
"""

from __future__ import annotations

import functools
import heapq
import itertools
import re
import sys
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import clear_of, idle_memory_released, small_batches, table

MARK = "▁"
#: Longest unit of the relational lattice (bits of a mask), and characters of a block.
LONGEST, BLOCK = 38, 14_000_000
#: Bits of a mask that travel with a unit's place in its block.
MASK_BITS = 39
#: Stretches of text whose units a worker remembers.
REMEMBERED = 50_000
#: Rows that leave a worker at once, and words whose ids are laid out at once.
ROWS, AT_ONCE = 256, 50_000
#: The bit of a mask that says: a merge opened one that should have come before.
BAD = 1 << 62


class Model:
    """The piece table of a model file: normal pieces with ids and scores, and the ids of single bytes."""

    def __init__(self, path: str):
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        n = sp.get_piece_size()
        self.bytes = {int(sp.id_to_piece(i)[3:5], 16): i for i in range(n) if sp.is_byte(i)}
        self.ids = {sp.id_to_piece(i): i for i in range(n) if not (sp.is_byte(i) or sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i))}
        self.scores = {p: sp.get_score(i) for p, i in self.ids.items()}
        self.unknown = sp.unk_id()
        self.longest = max(map(len, self.ids), default=1)
        if any(MARK in p.lstrip(MARK) for p in self.ids):
            raise ValueError("a piece goes on after a blank: units cannot be cut at blanks")
        letters = "".join(sorted({c for p in self.ids for c in p} - {MARK}))
        own = f"[{re.escape(letters)}]" if letters else "(?!)"
        # inside no piece does such a sign follow a letter, so a word of letters before one is a unit
        follows = {p[i + 1] for p in self.ids for i in range(len(p) - 1) if p[i].isalpha()}
        alpha = re.escape("".join(c for c in letters if c.isalpha()))
        on = re.escape("".join(c for c in letters if c.isalnum() or c in follows))
        word = f"{MARK}*[{alpha}]++(?![{on}])|" if alpha else ""
        #: by code point: 1, a letter; 2, no word ends before it
        self.classes = np.zeros(sys.maxunicode + 1, np.uint8)
        for c in letters:
            self.classes[ord(c)] = c.isalpha() | (c.isalnum() or c in follows) << 1
        self.units = re.compile(f"{word}{MARK}*{own}+|{MARK}+|[^{re.escape(letters)}{MARK}]", re.DOTALL)
        self.by_id = {i: p.replace(MARK, " ").encode() for p, i in self.ids.items()} | {i: bytes([b]) for b, i in self.bytes.items()}
        self.size = n
        self.pairs = {p[i : i + 2] for p in self.ids for i in range(len(p) - 1)}
        self.known: dict[str, tuple[str, ...]] = {}

    @functools.cached_property
    def settled(self) -> set[str]:
        """The pieces that are encoded as themselves."""
        return {p for p in self.ids if self.merged(p) == [p]}

    @functools.cached_property
    def outranked(self) -> set[str]:
        """The pieces that begin or end a piece with a better score: merging to one may open a merge that comes before it."""
        inner = ((p[a:b], s) for p, s in self.scores.items() for a, b in [*((0, k) for k in range(1, len(p))), *((k, len(p)) for k in range(1, len(p)))])
        return {x for x, s in inner if self.scores.get(x, s) < s}

    def stretches(self, texts: pa.Array) -> pa.ListArray:
        """Each text cut before blanks, its stretches without their first mark."""
        plain = pc.invert(pc.fill_null(pc.match_substring_regex(texts, f"  |{MARK}|^ |^$"), True))
        if pc.all(plain).as_py():
            return pc.split_pattern(texts, " ")
        cut = pc.split_pattern(texts, " ")
        odd = [None if t is None else [x[1:] for x in re.findall(f"{MARK}+[^{MARK}]*", MARK + t.replace(" ", MARK))] if t else [] for t in pc.filter(texts, pc.invert(plain)).to_pylist()]
        at = pc.indices_nonzero(pc.invert(plain))
        order = np.arange(len(texts))
        order[at.to_numpy()] = len(texts) + np.arange(len(odd))
        return pa.concat_arrays([cut, pa.array(odd, cut.type)]).take(pa.array(order))

    @functools.cached_property
    def piece_names(self) -> pa.Array:
        return pa.array([*self.ids], pa.string())

    @functools.cached_property
    def piece_numbers(self) -> np.ndarray:
        """The ids of `piece_names`, and last the unknown piece's."""
        return np.array([*self.ids.values(), self.unknown], np.int32)

    @functools.cached_property
    def byte_numbers(self) -> np.ndarray:
        return np.array([self.bytes.get(b, self.unknown) for b in range(256)], np.int32)

    @functools.cached_property
    def settled_array(self) -> pa.Array:
        return pa.array([*self.settled], pa.string())

    @functools.cached_property
    def piece_bytes(self) -> pa.Array:
        """By id, the bytes; then the bytes without the first."""
        own = [self.by_id.get(i, b"") for i in range(self.size)]
        return pa.array([*own, *(x[1:] for x in own)], pa.binary())

    def units_of(self, part: str) -> tuple[str, ...]:
        """The units of a text with marks for blanks: no piece crosses from one to the next."""
        if (own := self.known.get(part)) is None:
            if len(self.known) > REMEMBERED:
                self.known.clear()
            parts: list[str] = []
            for u in self.units.findall(part):
                if not u[1:].isalpha():
                    begin = 0
                    for i in range(1, len(u)):
                        if u[i - 1 : i + 1] not in self.pairs:
                            parts.append(u[begin:i])
                            begin = i
                    u = u[begin:]
                parts.append(u)
            own = self.known[part] = tuple(parts)
        return own

    def split(self, text: str) -> list[str]:
        return [u for x in self.stretches(pa.array([text]))[0].as_py() for u in self.units_of(MARK + x)]

    def piece_ids(self, pieces: list[str]) -> list[int]:
        out: list[int] = []
        for p in pieces:
            if (i := self.ids.get(p)) is not None:
                out.append(i)
            else:
                out += [self.bytes.get(b, self.unknown) for b in p.encode("utf-8", "surrogatepass")] if self.bytes else [self.unknown]
        return out

    def merged(self, unit: str) -> list[str]:
        """The merges of one unit, best score first, then leftmost, with a heap."""
        n, right, left, text = len(unit), [*range(1, len(unit) + 1)], [*range(-1, len(unit) - 1)], [*unit]
        heap: list[tuple[float, int, str]] = []

        def offer(i: int) -> None:
            if i >= 0 and right[i] < n and (s := self.scores.get(text[i] + text[right[i]])) is not None:
                heapq.heappush(heap, (-s, i, text[i] + text[right[i]]))

        for i in range(n):
            offer(i)
        while heap:
            _, i, both = heapq.heappop(heap)
            j = right[i]
            if not text[i] or j >= n or text[i] + text[j] != both:
                continue
            text[i], text[j], right[i] = both, "", right[j]
            if right[i] < n:
                left[right[i]] = i
            offer(left[i])
            offer(i)
        return [t for t in text if t]


@functools.lru_cache(2)
def model_at(path: str) -> Model:
    return Model(path)


def cut(unit: str, mask: int) -> list[str]:
    """The pieces between the set bits of a mask (bit p: a cut before character p)."""
    out, at, mask = [], 0, mask >> 1
    while mask:
        step = (mask & -mask).bit_length()
        out.append(unit[at : at + step])
        at, mask = at + step, mask >> step
    return out


def laid(strings: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of strings without nulls, and where each begins, with the end."""
    _, offsets, data = strings.buffers()
    ends = np.frombuffer(offsets, np.int32)[strings.offset : strings.offset + len(strings) + 1] if len(strings) else np.zeros(1, np.int32)
    return np.frombuffer(data or b"", np.uint8)[ends[0] : ends[-1]], ends - ends[0]


def strings(data: np.ndarray, offsets: np.ndarray) -> pa.Array:
    """The strings that stand one after another in the bytes."""
    return pa.StringArray.from_buffers(len(offsets) - 1, pa.py_buffer(offsets.astype(np.int32)), pa.py_buffer(data))


def characters(data: np.ndarray) -> np.ndarray:
    """Where each character begins."""
    return np.flatnonzero((data & 0xC0) != 0x80).astype(np.int32)


def piece_table(spark: SparkSession, model: Model) -> DataFrame:
    """[piece, score, rank]: ranks by score, best first; odd for pieces that are outranked."""
    late, ranks = model.outranked, {x: k for k, x in enumerate(sorted({*model.scores.values()}, reverse=True))}
    return spark.createDataFrame([(p, float(x), 2 * ranks[x] + (p in late)) for p, x in model.scores.items()], "piece string, score double, rank long")


def lattice(units: DataFrame, pieces: DataFrame, longest: int, edge: Column, shortest: int = 2) -> DataFrame:
    """[unit] distinct -> [unit, edges] of units with an edge, sorted; `edge` is made of piece, its columns, and where it stands: i and l."""
    parts = units.withColumn("i", F.explode(F.sequence(F.lit(0), F.length("unit") - shortest))).withColumn("l", F.explode(F.sequence(F.lit(shortest), F.least(F.lit(longest), F.length("unit") - F.col("i")))))
    hits = parts.withColumn("piece", F.expr("substring(unit, i + 1, l)")).join(F.broadcast(pieces), "piece")
    return hits.groupBy("unit").agg(F.sort_array(F.collect_list(edge)).alias("edges"))


def merge_edge() -> Column:
    """The place in the order of merges (rank, then place; odd for outranked pieces), the ends as bits, the places between them as bits."""
    order = F.expr("shiftleft(shiftright(rank, 1), 8) | shiftleft(i, 1) | (rank & 1)")
    return F.struct(order.alias("order"), F.expr("shiftleft(1L, i) | shiftleft(1L, i + l)").alias("ends"), F.expr("shiftleft(1L, i + l) - shiftleft(1L, i + 1)").alias("inner"))


def path_edge() -> Column:
    return F.struct((-F.col("score")).alias("cost"), F.col("i").alias("start"), (F.col("i") + F.col("l")).alias("stop"))


def fits(mask: Column, e: Column) -> Column:
    """The edge spans exactly two present pieces."""
    return (mask.bitwiseAND(e["ends"]) == e["ends"]) & (F.bit_count(mask.bitwiseAND(e["inner"])) == 1)


def whole_mask(unit: Column) -> Column:
    return F.element_at(F.array(*(F.lit(2 ** (k + 1) - 1).cast("long") for k in range(1, LONGEST + 1))), F.length(unit))


def merges(unit: Column, edges: Column) -> Column:
    """The cut mask after all merges: each step takes the cheapest edge that spans exactly two present pieces."""
    first = lambda mask: F.get(F.filter(edges, lambda e: fits(mask, e)), F.lit(0))
    step = lambda mask, _: F.coalesce(mask.bitwiseAND(F.bitwise_not(first(mask)["inner"])), mask)
    return F.aggregate(F.sequence(F.lit(1), F.length(unit) - 1), whole_mask(unit), step)


def merges_in_order(unit: Column, edges: Column) -> Column:
    """The same by one pass over the edges in order; with BAD set if a merge opened one that stands before it, so the pass may be wrong."""

    def step(mask: Column, e: Column) -> Column:
        after = mask.bitwiseAND(F.bitwise_not(e["inner"]))
        opened = (e["order"].bitwiseAND(F.lit(1)) == 1) & F.exists(edges, lambda f: (f["order"] < e["order"]) & fits(after, f))
        return F.when(fits(mask, e), F.when(opened, after.bitwiseOR(F.lit(BAD).cast("long"))).otherwise(after)).otherwise(mask)

    return F.aggregate(edges, whole_mask(unit), step)


def viterbi(unit: Column, edges: Column) -> Column:
    """The cut mask of the cheapest path; edges of one character must be there, for unknown characters too."""
    n = F.length(unit)
    start = F.array(F.struct(F.lit(0.0).alias("cost"), F.lit(0).alias("back")))

    def reach(best: Column, j: Column) -> Column:
        come = F.transform(F.filter(edges, lambda e: e["stop"] == j), lambda e: F.struct((F.element_at(best, e["start"] + 1)["cost"] + e["cost"]).alias("cost"), e["start"].alias("back")))
        return F.array_append(best, F.array_min(come))

    best = F.aggregate(F.sequence(F.lit(1), n), start, reach)
    bit = lambda p: F.element_at(F.array(*(F.lit(2**k).cast("long") for k in range(LONGEST + 1))), p + 1)
    begin = F.struct(n.alias("at"), bit(n).alias("mask"))

    def back(acc: Column, _: Column) -> Column:
        to = F.when(acc["at"] > 0, F.element_at(best, acc["at"] + 1)["back"]).otherwise(F.lit(0))
        return F.struct(to.alias("at"), acc["mask"].bitwiseOR(bit(to)).alias("mask"))

    return F.aggregate(F.sequence(F.lit(1), n), begin, back)["mask"]


class Vocabulary:
    """The units of distinct stretches: of a stretch, the word that leads it and the tail after it (all of it where no word leads)."""

    def __init__(self, model: Model, stretches: pa.Array):
        data, begins = laid(stretches)
        at = np.append(characters(data), len(data))
        classes = model.classes[np.frombuffer(data.tobytes().decode().encode("utf-32-le"), np.uint32)]
        first = np.searchsorted(at, begins).astype(np.int32)
        # the first character of each stretch that is no letter, or its end
        others = np.append(np.flatnonzero(classes & 1 == 0), len(classes))
        stop = np.minimum(others[np.searchsorted(others, first[:-1])], first[1:])
        led = (stop > first[:-1]) & ((stop == first[1:]) | (np.append(classes, 0)[stop] & 2 == 0))
        halves = np.empty(2 * len(led) + 1, np.int32)
        halves[::2], halves[1::2] = begins, np.where(led, at[stop], begins[1:])
        halves = strings(data, halves)
        places = 2 * np.flatnonzero(led)
        word, rest = (halves.take(pa.array(places + k)).dictionary_encode() for k in (0, 1))
        del data, at, classes, first, others, stop, halves, places
        words = pc.binary_join_element_wise(MARK, word.dictionary, "")
        alone = stretches.filter(pa.array(~led)).to_pylist()
        tails = rest.dictionary.to_pylist()
        self.tails = [*(model.units_of(t) for t in tails), *(model.units_of(MARK + x) for x in alone)]
        self.of_tails = pa.array([*{u for t in self.tails for u in t}], pa.string())
        self.units = pc.unique(pa.concat_arrays([words, self.of_tails]))
        size = pc.utf8_length(self.units)
        asked = pc.and_(pc.and_(pc.greater_equal(size, 2), pc.less_equal(size, LONGEST)), pc.invert(pc.is_in(self.units, model.settled_array)))
        at = pc.indices_nonzero(asked)
        #: places in `units` of those that go to the lattice, in the units' order
        self.asked = at.take(pc.array_sort_indices(self.units.take(at)))
        # elements: words, then tails, then nothing; two for each stretch
        n, nothing = len(words), len(words) + len(self.tails)
        self.n_words, self.pairs = n, np.full((len(stretches), 2), nothing, np.int32)
        self.pairs[led, 0] = word.indices.to_numpy()
        self.pairs[led, 1] = n + rest.indices.to_numpy()
        self.pairs[~led, 1] = n + len(tails) + np.arange(len(alone))

    def unit_ids(self, model: Model, packed: np.ndarray, fold: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The ids of all units one after another; where each unit's begin, and how many they are. packed: places among the asked, and cuts."""
        data, offsets = laid(self.units)
        at = np.append(characters(data), len(data)).astype(np.int32)
        first = np.searchsorted(at, offsets).astype(np.int32)
        sizes = np.diff(first)
        begins = np.zeros(len(at) + LONGEST, bool)
        begins[first] = True
        of = self.asked.to_numpy()[packed >> MASK_BITS]
        for p in range(1, LONGEST + 1):  # a cut at the end is the next unit's begin
            begins[first[of[packed >> p & 1 == 1]] + p] = True
        alone = (sizes > 1) & ~pc.is_in(self.units, model.settled_array).to_numpy(zero_copy_only=False)
        alone[of] = False
        for k in np.flatnonzero(alone).tolist():
            place = int(first[k])
            for piece in model.merged(self.units[k].as_py()) if fold == "merges" else self.units[k].as_py():
                begins[place] = True
                place += len(piece)
        # the cuts of one unit after another's leave its pieces standing one after another
        own = np.flatnonzero(begins[: len(at)])
        ends = at[own]
        found = pc.fill_null(pc.index_in(strings(data, ends), model.piece_names), -1).to_numpy(zero_copy_only=False)
        ids, many = model.piece_numbers[found], np.ones(len(found), np.int32)
        if model.bytes and (lost := found < 0).any():
            many[lost] = np.diff(ends)[lost]
            ids, by_byte = np.repeat(ids, many), np.repeat(lost, many)
            ids[by_byte] = model.byte_numbers[gathered(data, ends[:-1][lost], many[lost])]
        starts = np.concatenate([[0], np.cumsum(many)])[np.searchsorted(own, first)]
        return ids, starts[:-1], np.diff(starts)

    def elements(self, model: Model, packed: np.ndarray, fold: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The ids of all elements; where each element's begin, and how many they are."""
        ids, starts, sizes = self.unit_ids(model, packed, fold)
        units = pc.index_in(pa.array([u for t in self.tails for u in t], pa.string()), self.units).to_numpy(zero_copy_only=False).astype(np.int64)
        ends = np.concatenate([[0], np.cumsum(sizes[units])])[np.concatenate([[0], np.cumsum([len(t) for t in self.tails], dtype=np.int64)])]
        flat = np.concatenate([ids, gathered(ids, starts[units], sizes[units])])
        n = self.n_words
        return flat, np.concatenate([starts[:n], len(ids) + ends[:-1], [0]]).astype(np.int32), np.concatenate([sizes[:n], np.diff(ends), [0]]).astype(np.int32)


def blocks_of(docs: DataFrame, path: str, text_at: int, units: bool) -> DataFrame:
    """The rows in blocks, named by a hash of their content: [of, at, units], the units that go to the lattice in lists of their places; or [block, blob], the rows compressed."""

    def block(parts: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        name = xxhash.xxh3_64()
        for b in parts:
            for t in b.column(text_at):
                name.update(t.as_buffer() if t.is_valid else b"\0")
        for b in parts:
            for k, c in enumerate(b.columns):
                if k != text_at and pa.types.is_integer(c.type):
                    name.update(c.fill_null(0).to_numpy(zero_copy_only=False).tobytes())
        key = name.intdigest() - 2**63
        if units:
            model = model_at(path)
            texts = pa.concat_arrays([b.column(text_at) for b in parts])
            own = Vocabulary(model, pc.unique(model.stretches(texts).flatten()))
            if len(own.asked):
                asked = own.units.take(own.asked)
                yield pa.RecordBatch.from_arrays([pa.array([key], pa.int64()), pa.ListArray.from_arrays(pa.array([0, len(asked)], pa.int32()), asked)], names=["of", "units"])
        else:
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, parts[0].schema, options=pa.ipc.IpcWriteOptions(compression=pa.Codec("zstd", compression_level=4))) as w:
                for b in pa.Table.from_batches(parts).combine_chunks().to_batches():
                    w.write_batch(b)
            yield pa.RecordBatch.from_arrays([pa.array([key], pa.int64()), pa.array([sink.getvalue().to_pybytes()], pa.binary())], names=["block", "blob"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts, size = [], 0
        for batch in batches:
            begin, lengths = 0, pc.fill_null(pc.utf8_length(batch.column(text_at)), 0).to_numpy(zero_copy_only=False)
            for i, n in enumerate(lengths.tolist()):
                size += n + 1
                if size >= BLOCK:
                    parts.append(batch.slice(begin, i + 1 - begin))
                    yield from block(parts)
                    parts, size, begin = [], 0, i + 1
            if begin < batch.num_rows:
                parts.append(batch.slice(begin))
        if parts:
            yield from block(parts)
            parts.clear()
        idle_memory_released()

    return docs.mapInArrow(run, "of long, units array<string>" if units else "block long, blob binary")


def cuts_of(units: DataFrame, model: Model, fold: str) -> DataFrame:
    """[unit] distinct -> [unit, mask] of those with an edge."""
    pieces = piece_table(units.sparkSession, model)
    if fold == "viterbi":
        worst = min(model.scores.values(), default=0.0) - 10
        chars = units.select(F.explode(F.split("unit", "")).alias("piece")).distinct().join(F.broadcast(pieces), "piece", "left_anti").select("piece", F.lit(worst).alias("score"), F.lit(0).cast("long").alias("rank"))
        graph = lattice(units, pieces.unionByName(chars), model.longest, path_edge(), shortest=1)
        return graph.select("unit", viterbi(F.col("unit"), F.col("edges")).alias("mask"))
    graph = lattice(units, pieces, model.longest, merge_edge())
    quick = graph.withColumn("mask", merges_in_order(F.col("unit"), F.col("edges")))
    sure = F.col("mask").bitwiseAND(F.lit(BAD).cast("long")) == 0
    return quick.select("unit", F.when(sure, F.col("mask")).otherwise(merges(F.col("unit"), F.col("edges"))).alias("mask"))


def gathered(values: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The stretches of `values` that begin at `starts`, one after another."""
    ends = np.cumsum(sizes)
    return values[np.arange(ends[-1] if len(ends) else 0) + np.repeat(starts - (ends - sizes), sizes)]


def ids_of(model: Model, texts: pa.Array, packed: np.ndarray, fold: str) -> pa.ListArray:
    """The ids of each text, from the cuts of the block's asked units, packed with their places."""
    lists = model.stretches(texts)
    counts = pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False)
    words = lists.flatten().dictionary_encode()
    at = words.indices.to_numpy(zero_copy_only=False)
    own = Vocabulary(model, words.dictionary)
    del lists, words
    (flat, starts, sizes), pairs = own.elements(model, packed, fold), own.pairs
    del own
    word_sizes = sizes[pairs[:, 0]] + sizes[pairs[:, 1]]
    word_ends = np.zeros(len(at) + 1, np.int32)
    np.cumsum(word_sizes[at], out=word_ends[1:])
    values = np.empty(word_ends[-1], np.int32)
    for k in range(0, len(at), AT_ONCE):
        part = pairs[at[k : k + AT_ONCE]].ravel()
        values[word_ends[k] : word_ends[min(len(at), k + AT_ONCE)]] = gathered(flat, starts[part], sizes[part])
    ends = np.zeros(len(counts) + 1, np.int32)
    np.cumsum(counts, out=ends[1:])
    return pa.ListArray.from_arrays(pa.array(word_ends[ends]), pa.array(values), mask=texts.is_null())


def joined(model: Model, lists: pa.ListArray) -> pa.Array:
    """The bytes of the texts of lists of known ids, as decoding gives them."""
    at = lists.flatten().to_numpy(zero_copy_only=False).copy()
    ends = np.concatenate([[0], np.cumsum(pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False))])
    at[ends[:-1][ends[:-1] < ends[1:]]] += model.size  # the first piece goes without its blank
    return pc.binary_join(pa.ListArray.from_arrays(pa.array(ends, pa.int32()), model.piece_bytes.take(pa.array(at))), b"")


def encoded(docs: DataFrame, path: str, text: str = "text", fold: str = "merges", check: str | None = None) -> DataFrame:
    """Every row, with piece_ids: array<int>; with `check`, a column of that name says whether decoding them gives the text."""
    small_batches(docs.sparkSession)
    names = docs.columns
    flat = docs.toDF(*(f"c{i}" for i in range(len(names))))
    at, model = names.index(text), model_at(path)
    # dealt by unit once: both the distinct units and the join read this exchange, so all its columns are asked for
    wanted = blocks_of(flat, path, at, units=True).select("of", F.posexplode("units").alias("at", "unit")).repartition("unit")
    once = wanted.groupBy("unit").agg(F.min("of").alias("of"), F.min("at").alias("at")).filter("of IS NOT NULL AND at >= 0").select("unit")
    met = wanted.join(cuts_of(once, model, fold).hint("shuffle_hash"), "unit").select("of", F.expr(f"shiftleft(CAST(at AS LONG), {MASK_BITS}) | mask").alias("cut"))
    met = met.groupBy("of").agg(F.collect_list("cut").alias("cuts"))  # at most the units of a block

    def assemble(left: pa.Table, right: pa.Table) -> pa.Table:
        own, out = model_at(path), []
        packed = right.column("cuts").combine_chunks().flatten().to_numpy(zero_copy_only=False) if right.num_rows else np.zeros(0, np.int64)
        for blob in left.column("blob"):
            rows = pa.ipc.open_stream(pa.BufferReader(blob.as_buffer())).read_all().combine_chunks()
            for b in rows.to_batches():  # one
                ids = ids_of(own, b.column(at), packed, fold)
                idle_memory_released()
                for k in range(0, b.num_rows, ROWS):
                    part, some = b.slice(k, ROWS), ids.slice(k, ROWS)
                    more = [pc.fill_null(pc.equal(joined(own, some), part.column(at).cast(pa.binary())), True)] if check else []
                    out.append(pa.RecordBatch.from_arrays([*part.columns, some, *more], names=[*b.schema.names, *results]))
        return pa.Table.from_batches(out)

    results = ["piece_ids", *([check] if check else [])]
    kinds = ", ".join(f"c{i} {f.dataType.simpleString()}" for i, f in enumerate(docs.schema)) + ", piece_ids array<int>" + f", {check} boolean" * bool(check)
    done = blocks_of(flat, path, at, units=False).groupBy("block").cogroup(met.groupBy("of")).applyInArrow(assemble, kinds)
    return done.toDF(*clear_of(names, results), *results)


def decoded(ids: Column, model: Model) -> Column:
    """The text of an array of ids, without the blank that begins it; ids that the model lacks stand for nothing."""
    own = [model.by_id.get(i, b"") for i in range(model.size)]
    part = [x.decode("utf-8", "ignore") for x in own]
    apart = next(c for c in map(chr, range(0xE000, 0xF900)) if not any(c in x for x in part))  # a sign of private use
    listed = lambda values: F.split(F.lit(apart.join(values)), apart)
    text = lambda table, i: F.when((i >= 0) & (i < model.size), F.get(table, i))
    # bytes of characters that are not pieces are joined as bytes; all else as text
    broken = listed("1" if x.decode("utf-8", "ignore").encode() != x else "" for x in own)
    plain = F.array_join(F.transform(ids, lambda i: text(listed(part), i)), "")
    raw = F.decode(F.unhex(F.array_join(F.transform(ids, lambda i: text(listed(x.hex() for x in own), i)), "")), "UTF-8")
    whole = F.when(F.exists(ids, lambda i: text(broken, i) == "1"), raw).otherwise(plain)
    return F.when(F.size(ids) > 0, F.substring(whole, F.lit(2), F.length(whole))).when(ids.isNotNull(), F.lit(""))


def query(spark: SparkSession, sf_dir: str, path: str | None = None, fold: str = "merges") -> DataFrame:
    from keytide import _tokenizer_assets

    path = path or _tokenizer_assets.path("piece_bpe_32k.model")
    out = encoded(table(spark, sf_dir, "documents").select("doc_id", "text"), path, fold=fold, check="round_trip")
    return out.select("doc_id", F.size("piece_ids").cast("long").alias("n_pieces"), "round_trip", "piece_ids")


def best_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same texts by the Viterbi fold: of all ways to cut a unit, the one with the best sum of the model's scores."""
    return query(spark, sf_dir, fold="viterbi")
