"""Cross-entropy difference (operator 6).

Two word n-gram models, one of a target corpus and one of the background.  A
document's score is the mean over its tokens of the target model's loss minus
the background model's: the lower, the more it reads like the target.

A token is a run of letters and digits of any script; punctuation and the
characters of scripts written without blanks stand alone.  There is no cap:
vocabulary and contexts grow with the corpus.  An n-gram is a 50-bit hash and a
bit that tells words from longer ones; of 10**10 distinct n-grams about one in
10**5 shares its key.

Documents are dealt to blocks by id.  A block sends each of its distinct n-grams
once to the bucket that owns its range of keys, packed and with its own counts,
so no n-gram is hot; a bucket sums over blocks and sends the sums back in the order
in which they came, and the block scores its documents.  The driver only holds the
number of words and characters.  Both models are smoothed alike (each order leans
on the one below with a fixed weight; add one at the bottom).

The character models over a bounded alphabet, further down, serve small corpora.
"""

from __future__ import annotations

import unicodedata
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import released, slices, texts_of, tidied

#: Tokens of the longest n-gram.
ORDER = 3
#: Weight of the order below, in tokens.
LEAN = 4.0
#: Characters of a block of documents.
BLOCK = 8 << 20
#: Codes of a character model's vocabulary; the model's size is its cube.
VOCABULARY = 96
#: Code points scored at once.
PIECE = 1 << 18
_EDGE = 10  # a line feed stands before each text


def _points(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), dtype=np.uint32)


def character_counts(docs: DataFrame) -> DataFrame:
    """code, n: how often each code point occurs, over all texts."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(0x110000, dtype=np.int64)
        for batch in slices(batches):
            for text in texts_of(batch):
                own = np.bincount(_points(text))
                counts[: len(own)] += own
        codes = np.flatnonzero(counts)
        yield pa.record_batch([pa.array(codes.astype(np.int32)), pa.array(counts[codes])], names=["code", "n"])

    return docs.select("text").mapInArrow(work, "code int, n long").groupBy("code").agg(F.sum("n").alias("n"))


@dataclass
class Vocabulary:
    codes: np.ndarray  # of every code point

    @classmethod
    def most_frequent(cls, counts: DataFrame, size: int = VOCABULARY) -> Vocabulary:
        """The ``size - 1`` most frequent code points and the rest; the line feed is always one."""
        top = [r["code"] for r in counts.orderBy(F.desc("n"), "code").limit(size - 1).collect()]
        if _EDGE not in top:
            top = [*top[: size - 2], _EDGE]
        table = np.full(0x110000, len(top), dtype=np.uint8 if size <= 256 else np.uint16)
        table[top] = np.arange(len(top))
        return cls(table)

    @property
    def size(self) -> int:
        return int(self.codes.max()) + 1


def _cells(codes: np.ndarray, size: int) -> np.ndarray:
    """Cell of each character with the two before it; the text begins after two edges."""
    wide = codes.astype(np.int32)
    return (wide[:-2] * size + wide[1:-1]) * size + wide[2:]


def _pieces(batch: pa.RecordBatch, vocabulary: np.ndarray) -> Iterator[tuple[list[int], np.ndarray, np.ndarray]]:
    """(rows, starts, cells): n-gram cells of several texts at once, each text's own; long texts come in parts."""
    edge = vocabulary[_EDGE]
    rows, parts, size = [], [], 0
    n = int(vocabulary.max()) + 1

    def give():
        ends = np.cumsum([len(p) for p in parts])
        return rows, ends - [len(p) for p in parts], np.concatenate(parts)

    for row, text in enumerate(texts_of(batch)):
        if not text:
            continue
        codes = np.concatenate(([edge, edge], vocabulary[_points(text)]))
        for at in range(0, len(codes) - 2, PIECE):
            parts.append(_cells(codes[at : at + PIECE + 2], n))
            rows.append(row)
            size += len(parts[-1])
            if size >= PIECE:
                yield give()
                rows, parts, size = [], [], 0
    if parts:
        yield give()


def ngram_counts(docs: DataFrame, vocabulary: Vocabulary) -> DataFrame:
    """cell, background, target: exact counts over all texts; ``target`` is a boolean column of ``docs``."""
    codes, n = vocabulary.codes, vocabulary.size

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros((2, n**3), dtype=np.int64)
        for batch in slices(batches):
            target = np.array(batch.column(1).fill_null(False).to_numpy(zero_copy_only=False), dtype=bool)
            for rows, starts, cells in _pieces(batch, codes):
                counts[0] += np.bincount(cells, minlength=n**3)
                own = np.repeat(target[rows], np.diff(np.append(starts, len(cells))))
                if own.any():
                    counts[1] += np.bincount(cells[own], minlength=n**3)
        filled = np.flatnonzero(counts[0])
        yield pa.record_batch([pa.array(filled.astype(np.int32)), pa.array(counts[0][filled]), pa.array(counts[1][filled])], names=["cell", "background", "target"])

    return docs.select("text", "target").mapInArrow(work, "cell int, background long, target long").groupBy("cell").agg(F.sum("background").alias("background"), F.sum("target").alias("target"))


def losses(counts: np.ndarray, size: int) -> np.ndarray:
    """-log2 of the interpolated probability of every cell (Witten-Bell, uniform at the bottom)."""
    three = counts.reshape(size * size, size).astype(np.float64)
    levels = [three.reshape(size, size, size).sum(axis=(0, 1))[None, :], three.reshape(size, size, size).sum(axis=0), three]
    p = np.full((1, size), 1.0 / size)
    for level in levels:
        total, kinds = level.sum(axis=1, keepdims=True), (level > 0).sum(axis=1, keepdims=True)
        lower = np.tile(p, (len(level) // len(p), 1))  # the context without its first character
        p = np.where(total > 0, (level + kinds * lower) / np.maximum(total + kinds, 1), lower)
    return -np.log2(p).reshape(-1).astype(np.float32)


_COUNTED, _SCORED, _TARGET = 1, 2, 4  # roles of a row
_BLANK, _WORD, _SINGLE = 0, 1, 2
#: Scripts without blanks between words: Thai to Burmese, Khmer, kana, Han and their extensions.
_UNSPACED = ((0x0E00, 0x0EFF), (0x0F00, 0x109F), (0x1780, 0x17FF), (0x2E80, 0x2FDF), (0x3005, 0x3007), (0x3040, 0x30FF), (0x31F0, 0x31FF), (0x3400, 0x4DBF), (0x4E00, 0x9FFF), (0xF900, 0xFAFF), (0x20000, 0x3FFFF))
_TOTAL = np.uint64(0)  # stands for all tokens
KEY_BITS = 52
_TOP = np.uint64(1 << KEY_BITS - 1)
_EDGES = [np.uint64(k) for k in range(1, 16)]  # the context of a text's first token, by its length


@lru_cache(maxsize=1)
def _kinds() -> np.ndarray:
    """Blank, part of a word, or a token of its own, for every code point."""
    kinds = np.full(0x110000, _SINGLE, dtype=np.uint8)
    for code in range(0x110000):
        c = chr(code)
        category = unicodedata.category(c)
        if category[0] in "LNM":
            kinds[code] = _WORD
        elif category[0] in "ZC" or c.isspace():
            kinds[code] = _BLANK
    for first, last in _UNSPACED:
        kinds[first : last + 1] = np.where(kinds[first : last + 1] == _WORD, _SINGLE, kinds[first : last + 1])
    return kinds


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _tokens(points: np.ndarray, kinds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where tokens start, and their hashes."""
    word, used = kinds == _WORD, kinds != _BLANK
    start = used.copy()
    start[1:] &= ~(word[1:] & word[:-1])
    own = np.flatnonzero(start[used])
    if not len(own):
        return own, np.zeros(0, dtype=np.uint64)
    within = np.arange(int(used.sum())) - np.repeat(own, np.diff(np.append(own, int(used.sum()))))
    spread = _mix((points[used].astype(np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15) + (within.astype(np.uint64) << np.uint64(21)))
    return np.flatnonzero(start), _mix(np.add.reduceat(spread, own)) | np.uint64(1 << 63)


def _parts(texts: list[str]) -> Iterator[tuple[list[int], list[np.ndarray], bool]]:
    """(rows, code points, whether the first goes on from the part before); long texts are cut between tokens."""
    kinds = _kinds()
    rows, parts, size = [], [], 0
    for row, text in enumerate(texts):
        if len(text) <= PIECE:
            rows.append(row)
            parts.append(_points(text))
            size += len(text)
            if size >= PIECE:
                yield rows, parts, False
                rows, parts, size = [], [], 0
            continue
        at, step = 0, PIECE
        while at < len(text):
            points = _points(text[at : at + step + 1])
            end = len(points)
            if end > step:
                word = kinds[points] == _WORD
                cuts = np.flatnonzero(~(word[1:] & word[:-1]))
                if not len(cuts):  # a token longer than the part
                    step *= 2
                    continue
                end = int(cuts[-1]) + 1
            yield [row], [points[:end]], at > 0
            at, step = at + end, PIECE
    if rows:
        yield rows, parts, False


def ngrams(texts: list[str], order: int = ORDER) -> Iterator[tuple[np.ndarray, list[np.ndarray], list[np.ndarray], np.ndarray]]:
    """(row, n-grams of each order, their contexts, whether a text begins) of tokens; element k of contexts is of k tokens more than one."""
    kinds, last = _kinds(), []
    for rows, parts, goes_on in _parts(texts):
        gap = np.array([_EDGE], dtype=np.uint32)
        points = np.concatenate([x for part in parts for x in (gap, part)])
        at, own = _tokens(points, kinds[points])
        if not len(own):
            last = last if goes_on else []
            continue
        ends = np.cumsum([len(part) + 1 for part in parts])
        which = np.searchsorted(ends, at, side="right")
        first = np.append(True, which[1:] != which[:-1])
        first[0] = not (goes_on and last)
        grams, contexts = [own], []
        for k in range(1, order):
            before = np.empty_like(own)
            before[1:] = grams[-1][:-1]
            before[first] = _EDGES[k - 1]
            if not first[0]:
                before[0] = last[k - 1]
            contexts.append(before)
            grams.append(_mix(before * np.uint64(0xD1342543DE82EF95) + own) | np.uint64(1 << 63))
        last = [g[-1] for g in grams]
        yield np.array(rows)[which], grams, contexts, first


def _keyed(gram: np.ndarray, order: int) -> np.ndarray:
    """The key of hashed n-grams: a top bit above edges and total, 50 bits of hash, and whether it is a word."""
    return (gram << np.uint64(1) >> np.uint64(13) | np.uint64(1)) - np.uint64(order > 0) | _TOP


def _ranked(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The distinct keys in order, and the place of each key among them.

    Keys are sorted together with their places in one 64-bit word; what of the
    key doesn't fit decides afterwards, for the few that agree in all else.
    """
    bits = max(1, (len(keys) - 1).bit_length())
    drop = np.uint64(max(0, KEY_BITS + bits - 64))
    order = (keys >> drop) << np.uint64(bits) | np.arange(len(keys), dtype=np.uint64)
    order.sort()
    order &= np.uint64((1 << bits) - 1)
    found = keys[order]
    for i in np.flatnonzero(found[1:] < found[:-1]).tolist():
        same = slice(*(np.searchsorted(found >> drop, found[i] >> drop, side) for side in ("left", "right")))
        within = np.argsort(found[same], kind="stable")
        found[same], order[same] = found[same][within], order[same][within]
    new = np.concatenate(([True], found[1:] != found[:-1])) if len(found) else np.zeros(0, bool)
    at = np.empty(len(keys), dtype=np.int32)
    at[order] = np.cumsum(new, dtype=np.int32) - 1
    return found[new], at


def _planes(a: np.ndarray) -> np.ndarray:
    """The bytes of equal weight one after another: the high ones hardly differ and vanish when packed."""
    return np.ascontiguousarray(a).view(np.uint8).reshape(-1, 8).T


def _whole(planes: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(planes.reshape(8, -1).T).view(np.int64).reshape(-1)


def _zipped(a: np.ndarray) -> bytes:
    return pa.compress(_planes(a).tobytes(), codec="zstd", asbytes=True)


def _unzipped(data: bytes, n: int) -> np.ndarray:
    return _whole(np.frombuffer(pa.decompress(data, decompressed_size=8 * n, codec="zstd", asbytes=True), dtype=np.uint8))


def _pack(keys: np.ndarray, counts: np.ndarray) -> dict:
    """Rising keys as steps, and two counts for each."""
    return {"n": len(keys), "keys": _zipped(np.diff(keys, prepend=np.uint64(0))), "background": _zipped(counts[0]), "target": _zipped(counts[1])}


_PACKED = pa.schema([("bucket", pa.int32()), ("block", pa.int32()), ("n", pa.int64()), ("keys", pa.binary()), ("background", pa.binary()), ("target", pa.binary())])


def _marked(rows: pa.Table, good: pa.Table) -> Iterator[tuple[pa.RecordBatch, np.ndarray]]:
    """Slices of a block with their rows' roles."""
    ids = set(good.column("doc_id").to_pylist())
    for batch in slices(iter(rows.to_batches())):
        role = batch.column("role").to_numpy().copy()
        if ids:
            role |= np.array([_TARGET if i in ids else 0 for i in batch.column("doc_id").to_pylist()], dtype=role.dtype)
        yield batch, role


def _bucket_of(keys: np.ndarray, buckets: int) -> np.ndarray:
    """By ranges of the key; edges and the total, without the top bit, go to the first bucket."""
    spread = np.maximum(keys, _TOP) - _TOP
    return ((spread >> np.uint64(KEY_BITS - 33)) * np.uint64(buckets) >> np.uint64(32)).astype(np.int64)


def _parted(keys: np.ndarray, buckets: int) -> Iterator[tuple[int, slice]]:
    """Each bucket that rising keys reach, and its part of them."""
    own = _bucket_of(keys, buckets)
    for b in np.unique(own).tolist():
        yield b, slice(*np.searchsorted(own, [b, b + 1]))


def _distinct_words(rows: DataFrame, buckets: int) -> int:
    """Number of distinct words of the counted texts; a task sends each of its words once, packed."""

    @tidied
    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, fresh = np.zeros(0, dtype=np.uint64), []
        for batch in slices(batches):
            counted = [t for t, c in zip(texts_of(batch), batch.column(1).to_numpy() & _COUNTED, strict=True) if c]
            fresh += [_keyed(g[0], 0) for _, g, _, _ in ngrams(counted, 1)]
            if sum(map(len, fresh)) > len(words) + BLOCK:
                words, fresh = np.unique(np.concatenate([words, *fresh])), []
        words = np.unique(np.concatenate([words, *fresh]))
        for b, own in _parted(words, buckets):
            part = words[own]
            yield pa.record_batch([pa.array([b], pa.int32()), pa.array([len(part)], pa.int64()), pa.array([_zipped(np.diff(part, prepend=np.uint64(0)))], pa.binary())], names=["bucket", "n", "keys"])

    def merge(data: pa.Table) -> pa.Table:
        every = [np.cumsum(_unzipped(x, n).view(np.uint64), dtype=np.uint64) for x, n in zip(data.column("keys").to_pylist(), data.column("n").to_pylist(), strict=True)]
        return pa.table({"n": pa.array([len(np.unique(np.concatenate(every)))], pa.int64())})

    sent = rows.select("text", "role").mapInArrow(find, "bucket int, n long, keys binary")
    return sent.groupBy("bucket").applyInArrow(released(merge), "n long").agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]


def _score(rows: DataFrame, good: DataFrame, order: int, block_size: int) -> DataFrame:
    """``rows`` (doc_id, text, role) scored; ``good`` (doc_id) adds the target's role."""
    id_type = rows.schema["doc_id"].dataType
    size = rows.agg(F.coalesce(F.sum(F.length("text")), F.lit(0))).first()[0]
    blocks = max(1, -(-size // block_size))
    n_words = _distinct_words(rows, blocks)
    block = lambda *key: F.pmod(F.xxhash64(*key), F.lit(blocks)).cast("int").alias("block")
    dealt = rows.select(block(F.coalesce(F.xxhash64("doc_id"), F.lit(0)), F.when(F.col("doc_id").isNull(), F.col("text"))), "doc_id", "text", "role")
    marks = good.select(F.col("doc_id").cast(id_type).alias("doc_id")).where("doc_id is not null").distinct()
    marks = marks.select(block(F.xxhash64("doc_id"), F.lit(None).cast("string")), "doc_id")

    def count(rows: pa.Table, good: pa.Table) -> pa.Table:
        if not rows.num_rows:  # marks of ids that no document has
            return _PACKED.empty_table()
        kept, totals = [], np.zeros(2, dtype=np.int64)
        for batch, role in _marked(rows, good):
            for row, grams, contexts, first in ngrams(texts_of(batch), order):
                counted, target = role[row] & _COUNTED > 0, role[row] & (_COUNTED | _TARGET) == _COUNTED | _TARGET
                totals += counted.sum(), target.sum()
                flags = counted.astype(np.uint64) << np.uint64(1) | target.astype(np.uint64)
                kept += [_keyed(g, k) << np.uint64(2) | flags for k, g in enumerate(grams)]
                kept += [c[first] << np.uint64(2) | flags[first] for c in contexts]
        kept = np.concatenate([*kept, [_TOTAL]])
        kept.sort()
        at = np.flatnonzero(np.diff(kept >> np.uint64(2), prepend=np.uint64(1)))  # the total is 0, and there always
        keys = kept[at] >> np.uint64(2)
        counts = np.stack([np.add.reduceat(kept >> np.uint64(1) & np.uint64(1), at), np.add.reduceat(kept & np.uint64(1), at)]).astype(np.int64)
        del kept
        counts[:, 0] = totals
        number = rows.column("block")[0].as_py()
        out = [{"bucket": b, "block": number, **_pack(keys[own], counts[:, own])} for b, own in _parted(keys, blocks)]
        return pa.Table.from_pylist(out, schema=_PACKED)

    def add_up(data: pa.Table) -> pa.Table:
        sizes = data.column("n").to_pylist()
        read = lambda c: np.concatenate([_unzipped(x, n) for x, n in zip(data.column(c).to_pylist(), sizes, strict=True)])
        ends = np.cumsum(sizes)
        steps = read("keys").view(np.uint64)
        keys = np.cumsum(steps, dtype=np.uint64)
        keys -= np.repeat(np.concatenate((np.zeros(1, np.uint64), keys[ends[:-1] - 1])), sizes)  # each message begins anew
        _, at = _ranked(keys)
        sums = {c: np.split(np.bincount(at, read(c)).astype(np.int64)[at], ends[:-1]) for c in ("background", "target")}
        return pa.table({"block": data.column("block"), "bucket": data.column("bucket"), "n": data.column("n"), **{c: pa.array([_zipped(x) for x in own], pa.binary()) for c, own in sums.items()}})

    def score(rows: pa.Table, sums: pa.Table) -> pa.Table:
        batches = list(slices(iter(rows.to_batches())))
        kept = [[(row, len(grams[0]), first, [_keyed(g, k) for k, g in enumerate(grams)]) for row, grams, _, first in ngrams(texts_of(batch), order)] for batch in batches]
        # edges count as the contexts before first tokens
        fixed = [_TOTAL, *(_EDGES[: order - 1] if any(kept) else [])]
        keys, at = _ranked(np.concatenate([fixed, *(x for parts in kept for *_, grams in parts for x in grams)]))
        kept = [[(row, n, first) for row, n, first, _ in parts] for parts in kept]
        back = sorted(sums.to_pylist(), key=lambda x: x["bucket"])
        counts = [np.concatenate([_unzipped(x[c], x["n"]) for x in back]) for c in ("background", "target")]
        if len(counts[0]) != len(keys):
            raise ValueError("a block was read again with other rows")
        del keys
        if not counts[1][0]:  # no target: both models are the background's
            counts[1] = counts[0]
        out, done, last = [], len(fixed), []
        for batch, parts in zip(batches, kept, strict=True):
            sums_ = np.zeros((3, batch.num_rows))
            for row, n, first in parts:
                found = at[done : done + order * n].reshape(order, n)
                done += order * n
                below = []
                for k in range(order - 1):
                    below.append(np.append(last[k] if len(last) else 0, found[k][:-1]))
                    below[-1][first] = at[k + 1]
                last = found[:, -1]
                sums_[0] += np.bincount(row, minlength=batch.num_rows)
                for model in (0, 1):
                    c = counts[model]
                    p = (c[found[0]] + 1) / (c[0] + n_words + 1)
                    for gram, context in zip(found[1:], below, strict=True):
                        p = (c[gram] + LEAN * p) / (c[context] + LEAN)
                    sums_[1 + model] += np.bincount(row, -np.log2(p), batch.num_rows)
            tokens = np.maximum(sums_[0], 1)
            background, target = sums_[1] / tokens, sums_[2] / tokens
            columns = [batch.column("doc_id"), *map(pa.array, (sums_[0].astype(np.int64), target, background, target - background))]
            scored = pa.array(batch.column("role").to_numpy() & _SCORED > 0)
            out.append(pa.record_batch(columns, names=["doc_id", "n_tokens", "target_loss", "background_loss", "score"]).filter(scored))
        return pa.Table.from_batches(out) if out else pa.table({"doc_id": rows.column("doc_id"), **{n: pa.array([], t) for n, t in (("n_tokens", pa.int64()), ("target_loss", pa.float64()), ("background_loss", pa.float64()), ("score", pa.float64()))}})

    counted = dealt.groupBy("block").cogroup(marks.groupBy("block")).applyInArrow(released(count, cogrouped=True), "bucket int, block int, n long, keys binary, background binary, target binary")
    summed = counted.groupBy("bucket").applyInArrow(released(add_up), "block int, bucket int, n long, background binary, target binary")
    return dealt.groupBy("block").cogroup(summed.groupBy("block")).applyInArrow(released(score, cogrouped=True), f"doc_id {id_type.simpleString()}, n_tokens long, target_loss double, background_loss double, score double")


def score_documents(docs: DataFrame, corpus: DataFrame, *, order: int = ORDER, block_size: int = BLOCK) -> DataFrame:
    """doc_id, n_tokens, target_loss, background_loss (bits a token) and their difference ``score``.

    Scores ``docs`` (doc_id, text) by models of ``corpus`` (text, target): the
    background is all its rows, the target its marked rows.  Null and empty texts
    have no tokens and score 0.  Without a target both models are the
    background's.
    """
    role = F.lit(_COUNTED) + F.when(F.col("target"), F.lit(_TARGET)).otherwise(F.lit(0))
    counted = corpus.select(F.lit(None).cast(docs.schema["doc_id"].dataType).alias("doc_id"), "text", role.alias("role"))
    rows = docs.select("doc_id", "text", F.lit(_SCORED).alias("role")).unionByName(counted)
    return _score(rows, docs.select("doc_id").limit(0), order, block_size)


def score_labelled(docs: DataFrame, labels: DataFrame, *, order: int = ORDER, block_size: int = BLOCK) -> DataFrame:
    """``score_documents`` of ``docs`` by themselves: the target is the documents that any label calls good (quality 1).

    Labels grow with the corpus, so they are dealt to the blocks of their ids.
    """
    rows = docs.select("doc_id", "text", F.lit(_COUNTED | _SCORED).alias("role"))
    return _score(rows, labels.where("quality = 1").select("doc_id"), order, block_size)
