"""Benchmark decontamination with an FM-index per training shard (operator 4).

Words are coded by the vocabulary of the test phrases; any other word is
foreign, and no phrase runs across one.  A shard is what a task holds at once.
Its runs of vocabulary words that are long enough for some phrase become the
index text, each closed by its own separator, and the index is the usual one: a
Burrows-Wheeler transform under a wavelet matrix for ranks, and sampled suffix
positions.  All phrases search backwards together, their rows are walked to
sampled positions, and occurrences merge into removal spans.

Nothing is shuffled and nothing of the corpus is gathered.  The test phrases
are broadcast in blocks of bounded size, as arrays of codes; with more than one
block the spans of a document are merged after.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from .common import FOLD, folded_words, slices, tidied, tidy

WINDOW = 10
#: Words a shard gathers before it is indexed.
SHARD_WORDS = 1 << 18
#: Bytes of phrase text that one pass over the corpus searches.
BLOCK_BYTES = 8 << 20
#: Every so many positions of a run are sampled, and each run's first.
SAMPLE = 8


def words_of(text: bytes) -> list[bytes]:
    return text.translate(FOLD).split()


class WaveletMatrix:
    """Ranks of a symbol in any prefix, by one bit a level."""

    def __init__(self, values: np.ndarray, largest: int):
        self.levels: list[tuple[int, np.ndarray, int]] = []
        for shift in range(max(1, int(largest).bit_length()) - 1, -1, -1):
            bits = (values >> shift) & 1
            ones = np.zeros(len(values) + 1, dtype=np.int32)
            np.cumsum(bits, out=ones[1:])
            zeros = len(values) - int(ones[-1])
            self.levels.append((shift, ones, zeros))
            values = np.concatenate((values[bits == 0], values[bits == 1]))

    def rank(self, symbol: np.ndarray, i: np.ndarray) -> np.ndarray:
        """How often symbol[k] stands in the first i[k] values."""
        start = np.zeros_like(i)
        for shift, ones, zeros in self.levels:
            up = (symbol >> shift) & 1 == 1
            a, b = ones[start], ones[i]
            start, i = np.where(up, zeros + a, start - a), np.where(up, zeros + b, i - b)
        return i - start


class FMIndex:
    """Over runs of codes from 1; runs never touch, as each has a separator of its own."""

    def __init__(self, runs: np.ndarray, bounds: np.ndarray, largest: int):
        """runs: all runs' codes, one after the other; bounds: where each begins, and the end."""
        lengths = np.diff(bounds)
        n, count = len(runs) + len(lengths), len(lengths)
        text = np.zeros(n, dtype=np.int64)
        body = np.ones(n, dtype=bool)
        ends = bounds[1:] + np.arange(count)
        body[ends] = False
        text[body] = runs
        self.home = np.cumsum(body) - 1  # place in ``runs`` of a text position that isn't a separator
        rank = np.where(body, text + count, 0)
        rank[ends] = np.arange(count)  # separators differ, so no comparison crosses one
        rank = np.unique(rank, return_inverse=True)[1].astype(np.int64)
        step = 1
        while step < n and rank.max(initial=0) < n - 1:  # prefix doubling; ends with the longest repeat inside a run
            after = np.zeros(n, dtype=np.int64)
            after[:-step] = rank[step:] + 1
            rank = np.unique(rank * (n + 1) + after, return_inverse=True)[1].astype(np.int64)
            step *= 2
        order = np.empty(n, dtype=np.int64)
        order[rank] = np.arange(n)
        before = text[order - 1]
        before[order == 0] = 0
        self.bwt, self.matrix = before, WaveletMatrix(before, largest)
        self.first = np.zeros(largest + 2, dtype=np.int64)
        np.cumsum(np.bincount(text, minlength=largest + 1), out=self.first[1:])
        starts = np.zeros(n, dtype=bool)
        starts[0] = n > 0
        starts[ends[:-1] + 1] = True
        inside = np.arange(n) - np.repeat(bounds[:-1] + np.arange(count), lengths + 1)
        sampled = (starts | (inside % SAMPLE == 0))[order]
        self.marked = np.concatenate(([0], np.cumsum(sampled)))
        self.sample = order[sampled]
        self.is_sampled = sampled

    def search(self, phrases: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rows [low, high) of the suffixes that begin with each phrase; phrases are padded on the right."""
        low, high = np.zeros(len(phrases), dtype=np.int64), np.full(len(phrases), len(self.bwt), dtype=np.int64)
        for k in range(phrases.shape[1] - 1, -1, -1):
            on = np.flatnonzero((lengths > k) & (low < high))
            symbol = phrases[on, k]
            low[on] = self.first[symbol] + self.matrix.rank(symbol, low[on])
            high[on] = self.first[symbol] + self.matrix.rank(symbol, high[on])
        return low, high

    def locate(self, rows: np.ndarray) -> np.ndarray:
        """Places in ``runs`` of suffix rows, by walking back to sampled ones."""
        out, row, steps = np.empty(len(rows), dtype=np.int64), rows.copy(), 0
        left = np.arange(len(rows))
        while len(left):
            done = self.is_sampled[row]
            out[left[done]] = self.sample[self.marked[row[done]]] + steps
            left, row = left[~done], row[~done]
            symbol = self.bwt[row]
            row = self.first[symbol] + self.matrix.rank(symbol, row)
            steps += 1
        return self.home[out]


class Phrases:
    """The distinct windows of the test items, coded.

    ``texts``: the items' texts, null for none; ``names``: their ids, null for
    items that are in no list.  The vocabulary is coded from 1 in order of its
    words, and windows are rows of codes, padded with 0 on the right.
    """

    def __init__(self, texts: pa.Array, names: list, window: int = WINDOW):
        words, which, bounds = folded_words(texts)
        self.codes = {w: k for k, w in enumerate(sorted(set(words) - {""}), start=1)}
        coded = np.append(np.array([self.codes.get(w, 0) for w in words], dtype=np.int32)[which] if words else np.zeros(0, np.int32), np.zeros(window, np.int32))
        sizes = np.diff(bounds)
        item = np.repeat(np.arange(len(sizes)), np.where(sizes > 0, np.maximum(sizes - window + 1, 1), 0))
        first = np.flatnonzero(np.diff(item, prepend=-1))
        start = bounds[item] + np.arange(len(item)) - np.repeat(first, np.diff(np.append(first, len(item))))
        place = np.arange(window)
        every = np.where(place < np.minimum(sizes, window)[item][:, None], coded[start[:, None] + place], 0).astype(np.int32)
        self.windows, at = np.unique(every, axis=0, return_inverse=True) if len(every) else (every, np.zeros(0, np.int64))
        self.lengths = (self.windows > 0).sum(axis=1)
        self.shortest = int(self.lengths.min(initial=window))
        self.names = sorted({n for n in names if n is not None})
        rank = {n: k for k, n in enumerate(self.names)}
        named = np.array([rank.get(n, -1) for n in names], dtype=np.int64)[item] if len(item) else np.zeros(0, np.int64)
        own = np.unique(np.stack((at.reshape(-1), named), axis=1)[named >= 0], axis=0).reshape(-1, 2)
        #: items of window w: ``owner[owned[w]:owned[w + 1]]``, as places in ``names``
        self.owner, self.owned = own[:, 1], np.searchsorted(own[:, 0], np.arange(len(self.windows) + 1))

    def code(self, column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Codes of all words of a string column, 0 for foreign ones, and the bounds of each text."""
        words, which, bounds = folded_words(column)
        return np.fromiter((self.codes.get(w, 0) for w in words), dtype=np.int32, count=len(words))[which], bounds


def _spread(start: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """start[k], start[k] + 1, ... of each k's size, one after the other."""
    return np.repeat(start - np.concatenate(([0], np.cumsum(sizes)[:-1])), sizes) + np.arange(sizes.sum())


def search_shard(words: np.ndarray, sizes: np.ndarray, phrases: Phrases) -> tuple[np.ndarray, np.ndarray]:
    """Of documents whose words' codes stand one after the other: rows (document, start, end) of merged
    spans of hit words, and rows (document, item) with items as places in the phrases' names."""
    nothing = np.zeros((0, 3), np.int64), np.zeros((0, 2), np.int64)
    bounds = np.concatenate(([0], np.cumsum(sizes + 1)))  # a foreign place after each document
    codes = np.zeros(bounds[-1], dtype=np.int64)
    codes[_spread(bounds[:-1], sizes)] = words
    edge = np.flatnonzero(np.diff((codes > 0).astype(np.int8), prepend=0, append=0))
    a, b = edge[::2], edge[1::2]
    fit = b - a >= phrases.shortest
    a, b = a[fit], b[fit]
    if not len(a) or not len(phrases.windows):
        return nothing
    keep = _spread(a, b - a)
    index = FMIndex(codes[keep], np.concatenate(([0], np.cumsum(b - a))), len(phrases.codes))
    low, high = index.search(phrases.windows, phrases.lengths)
    found = np.flatnonzero(high > low)
    if not len(found):
        return nothing
    times = (high - low)[found]
    which = np.repeat(found, times)
    start = keep[index.locate(_spread(low[found], times))]
    cover = np.zeros(len(codes) + 1, dtype=np.int32)
    np.add.at(cover, start, 1)
    np.add.at(cover, start + phrases.lengths[which], -1)
    edge = np.flatnonzero(np.diff((np.cumsum(cover[:-1]) > 0).astype(np.int8), prepend=0, append=0))
    doc = np.searchsorted(bounds, edge[::2], side="right") - 1
    spans = np.stack((doc, edge[::2] - bounds[doc], edge[1::2] - bounds[doc]), axis=1)
    hits = np.unique(np.stack((np.searchsorted(bounds, start, side="right") - 1, which), axis=1), axis=0)
    n = np.diff(phrases.owned)[hits[:, 1]]
    items = np.stack((np.repeat(hits[:, 0], n), phrases.owner[_spread(phrases.owned[hits[:, 1]], n)]), axis=1)
    return spans, np.unique(items, axis=0)


def _blocks(benchmark: DataFrame, window: int, block_bytes: int) -> list[Broadcast]:
    """The items in broadcast blocks of bounded size; how many follows from their whole volume."""
    items = benchmark.select("item_id", "text").where("text is not null")
    volume = items.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = max(1, -(-volume // block_bytes))
    dealt = [items] if n == 1 else [items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(n)) == k) for k in range(n)]
    out = []
    for part in dealt:
        rows = part.toArrow().combine_chunks()
        names, texts = (rows.column(c).combine_chunks() if rows.num_rows else pa.array([], pa.string()) for c in ("item_id", "text"))
        out.append(benchmark.sparkSession.sparkContext.broadcast(Phrases(texts, names.to_pylist(), window)))  # of ``block_bytes`` of text
    tidy()
    return out


def _lists(rows: np.ndarray, n: int) -> np.ndarray:
    """Bounds of each document's rows."""
    return np.searchsorted(rows[:, 0], np.arange(n + 1)).astype(np.int32)


def searched(batches: Iterator[pa.RecordBatch], phrases: Phrases, shard_words: int) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray, np.ndarray]]:
    """Batches with their texts' words counted, and the rows of ``search_shard``, indexed shard by shard."""
    held: list[pa.RecordBatch] = []
    coded: list[tuple[np.ndarray, np.ndarray]] = []
    size = 0

    def flush() -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray, np.ndarray]]:
        sizes = np.concatenate([np.diff(bounds) for _, bounds in coded])
        spans, items = search_shard(np.concatenate([words for words, _ in coded]), sizes, phrases)
        at = 0
        for batch in held:
            to = at + batch.num_rows
            own = [x[slice(*np.searchsorted(x[:, 0], [at, to]))] - np.eye(1, x.shape[1], dtype=np.int64) * at for x in (spans, items)]
            yield batch, sizes[at:to], *own
            at = to

    for batch in slices(batches):
        held.append(batch)
        coded.append(phrases.code(batch.column(batch.schema.get_field_index("text"))))
        size += len(coded[-1][0])
        if size >= shard_words:
            yield from flush()
            held, coded, size = [], [], 0
    if held:
        yield from flush()


def find_contamination(docs: DataFrame, benchmark: DataFrame, *, window: int = WINDOW, shard_words: int = SHARD_WORDS, block_bytes: int = BLOCK_BYTES, into: str = "found") -> DataFrame:
    """All columns of ``docs`` with a struct ``into``: n_words, merged spans of hit words, items.

    A column of that name is replaced.

    Words are lower-cased (A-Z) runs of letters, digits and anything beyond
    ASCII.  An item's windows are ``window`` consecutive words, or all its words
    if it has fewer.  Null or wordless texts and items hit nothing; repeated
    items each count; an empty benchmark hits nothing.  An item without an id
    hits words but is in no list of items; ids may be of any type that sorts.
    """

    id_type = benchmark.schema["item_id"].dataType
    arrow_id = to_arrow_type(id_type)

    def scan(docs: DataFrame, shared: Broadcast) -> DataFrame:
        @tidied
        def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            phrases = shared.value
            names = pa.array(phrases.names, type=arrow_id)
            for batch, sizes, spans, items in searched(batches, phrases, shard_words):
                n = batch.num_rows
                pairs = pa.StructArray.from_arrays([pa.array(spans[:, k].astype(np.int32)) for k in (1, 2)], names=["start", "end"])
                columns = [pa.array(sizes, type=pa.int64()), pa.ListArray.from_arrays(pa.array(_lists(spans, n)), pairs), pa.ListArray.from_arrays(pa.array(_lists(items, n)), names.take(pa.array(items[:, 1])))]
                yield batch.append_column(into, pa.StructArray.from_arrays(columns, names=["n_words", "spans", "items"]))

        kept = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema)
        return docs.mapInArrow(work, f"{kept}, `{into}` struct<n_words:bigint,spans:array<struct<start:int,end:int>>,items:array<{id_type.simpleString()}>>")

    blocks = _blocks(benchmark, window, block_bytes)
    docs = docs.drop(into)
    out = scan(docs, blocks[0])
    for phrases in blocks[1:]:  # later blocks add to what earlier ones found
        both = scan(out.withColumnRenamed(into, "__earlier"), phrases)
        either = lambda field: (F.col(f"__earlier.{field}"), F.col(f"`{into}`.{field}"))
        added = F.struct(F.col(f"`{into}`.n_words").alias("n_words"), merged_spans(F.concat(*either("spans"))).alias("spans"), F.array_sort(F.array_union(*either("items"))).alias("items"))
        out = both.withColumn(into, added).drop("__earlier")
    return out


def merged_spans(spans):
    """Union of [start, end) spans, touching ones joined."""
    last = lambda done: F.element_at(done, -1)
    return F.aggregate(
        F.array_sort(spans),
        F.array().cast("array<struct<start:int,end:int>>"),
        lambda done, s: F.when((F.size(done) > 0) & (s["start"] <= F.get(done, F.size(done) - 1)["end"]), F.concat(F.slice(done, 1, F.greatest(F.size(done) - 1, F.lit(0))), F.array(F.struct(last(done)["start"].alias("start"), F.greatest(last(done)["end"], s["end"]).alias("end"))))).otherwise(F.concat(done, F.array(s))),
    )


def contamination_report(found: DataFrame) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated, removal spans (word positions)."""
    hit = F.aggregate("found.spans", F.lit(0).cast("long"), lambda n, s: n + s["end"] - s["start"])
    return found.select(
        "doc_id",
        F.col("found.n_words").alias("n_words"),
        hit.alias("n_hit"),
        F.size("found.items").cast("long").alias("n_items"),
        F.sha2(F.array_join(F.array_sort(F.transform("found.items", lambda x: x.cast("string"))), ","), 256).alias("items_sha256"),
        (hit > 0).alias("contaminated"),
    )


def remove_spans(text: bytes, spans: np.ndarray) -> bytes:
    """The text without the words of the spans and what stands between them."""
    folded, at, starts, ends = text.translate(FOLD), 0, [], []
    for word in folded.split():
        at = folded.index(word, at)
        starts.append(at)
        at += len(word)
        ends.append(at)
    out, done = [], 0
    for a, b in spans:
        out.append(text[done : starts[a]])
        done = ends[b - 1]
    return b"".join([*out, text[done:]])


def _cut(batch: pa.RecordBatch, spans: np.ndarray) -> pa.RecordBatch:
    """The batch with its texts cut at the spans (row, start, end), without texts that are left wordless by it."""
    if not len(spans):
        return batch
    column = batch.schema.get_field_index("text")
    texts, keep = batch.column(column).cast(pa.binary()).to_pylist(), np.ones(batch.num_rows, dtype=bool)
    at = _lists(spans, batch.num_rows)
    for i in np.unique(spans[:, 0]).tolist():
        texts[i] = remove_spans(texts[i], spans[at[i] : at[i + 1], 1:].tolist())
        keep[i] = bool(words_of(texts[i]))
    return batch.set_column(column, "text", pa.array(texts, type=pa.binary()).cast(pa.string())).filter(pa.array(keep))


def decontaminate(docs: DataFrame, benchmark: DataFrame, *, window: int = WINDOW, shard_words: int = SHARD_WORDS, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """``docs`` with hit passages cut out; a document left without a word goes.

    With one block of phrases, search and cut are one pass.
    """
    blocks = _blocks(benchmark, window, block_bytes)
    if len(blocks) == 1:
        shared = blocks[0]

        @tidied
        def once(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch, _, spans, _ in searched(batches, shared.value, shard_words):
                yield _cut(batch, spans)

        return docs.mapInArrow(once, docs.schema)

    names = docs.columns
    found = find_contamination(docs, benchmark, window=window, shard_words=shard_words, block_bytes=block_bytes, into="__found")

    @tidied
    def after(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            spans = [(i, x["start"], x["end"]) for i, s in enumerate(batch.column(batch.num_columns - 1).to_pylist()) for x in s]
            yield _cut(batch.select(names), np.array(spans, dtype=np.int64).reshape(-1, 3))

    return found.select(*[F.col(f"`{c}`") for c in names], F.col("__found.spans").alias("__found")).mapInArrow(after, docs.schema)
