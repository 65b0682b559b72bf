"""N-gram Jaccard join by MinHash banding (operator 1).

1. One pass over the texts gives each document the fingerprint of its set of
   word n-grams and its band hashes.  Equal sets collapse to one *node*.
2. Nodes that share a band hash share a bucket.  A bucket is described by its
   least node, the leader, so it costs a row per node and not a pair per pair.
   Two nodes with a common bucket have a common leader.
3. The nodes of a leader are compared on their full n-gram sets, in blocks of
   bounded size: a leader with many nodes becomes many block pairs, which are
   dealt over the tasks.  Blocks give counts and local components, never pairs.
   Nodes that share several leaders are counted under the least of them.
4. Links join into classes by alternating star contraction.

Nothing is capped or sampled: every pair with a common band hash is verified.
N-grams are 64-bit hashes; a set's fingerprint has 128 bits.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import folded_words, materialise, slices, tidied

GRAM = 5
THRESHOLD = 0.8
#: Nodes in a block; a block pair holds at most twice as many.
BLOCK = 128
#: Parts that a group's rows are dealt to before they meet what is known of their group.
SALTS = 64
#: n-grams hashed at once for one text, and matrix cells compared at once.
PIECE = 1 << 14
_MIX = np.uint64(0x9E3779B97F4A7C15)
_ONWARD = np.uint64(0xD6E8FEB86659FD93)


def choose_bands(threshold: float = THRESHOLD, recall: float = 0.999, most_hashes: int = 128) -> tuple[int, int]:
    """(bands, rows): the most selective banding that finds a pair at the threshold with this chance."""
    best = None
    for rows in range(1, 33):
        chance = threshold**rows
        bands = math.ceil(math.log(1 - recall) / math.log(1 - chance)) if chance < 1 else 1
        if bands * rows <= most_hashes:
            best = (bands, rows)
    if best is None:
        raise ValueError("no banding reaches this recall with so few hashes")
    return best


def word_hashes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words of a string column, and the bounds of each text; a word is hashed once a batch."""
    words, which, bounds = folded_words(column)
    return np.fromiter(map(xxhash.xxh64_intdigest, words), dtype=np.uint64, count=len(words))[which], bounds


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * _ONWARD
    x = (x ^ (x >> np.uint64(32))) * _ONWARD
    return x ^ (x >> np.uint64(32))


def gram_set(words: np.ndarray, gram: int = GRAM) -> np.ndarray:
    """Sorted distinct n-gram hashes; fewer words than ``gram``, but not none, are one n-gram."""
    if not len(words):
        return np.zeros(0, dtype=np.uint64)
    size = min(gram, len(words))
    out = np.full(len(words) - size + 1, size, dtype=np.uint64)
    for k in range(size):
        out = out * _MIX + words[k : len(words) - size + 1 + k]
        out ^= out >> np.uint64(29)
    return np.unique(_mixed(out))


class Signer:
    """Band hashes of n-gram sets."""

    def __init__(self, bands: int, rows: int, seed: int = 1):
        random = np.random.default_rng(seed)
        self.bands, self.rows = bands, rows
        self.flip = random.integers(1, 1 << 63, bands * rows, dtype=np.uint64)[:, None]
        self.times = (random.integers(1, 1 << 63, bands * rows, dtype=np.uint64) | np.uint64(1))[:, None]

    def __call__(self, grams: np.ndarray) -> np.ndarray:
        least = np.full(self.bands * self.rows, np.iinfo(np.uint64).max, dtype=np.uint64)
        for at in range(0, len(grams), 512):
            np.minimum(least, ((grams[at : at + 512] ^ self.flip) * self.times).min(axis=1), out=least)
        out = np.arange(self.bands, dtype=np.uint64)
        for row in least.reshape(self.bands, self.rows).T:
            out = (out ^ row) * _MIX
            out ^= out >> np.uint64(31)
        return _mixed(out).view(np.int64)


def fingerprint(grams: np.ndarray) -> bytes:
    return xxhash.xxh3_128_digest(grams.tobytes())


def _print(grams: np.ndarray, text: str | None) -> bytes | None:
    """What makes texts the same node; without words a text can only be the same text."""
    if len(grams):
        return fingerprint(grams)
    return xxhash.xxh3_128_digest("wordless " + text) if text else None


def with_prints(docs: DataFrame, gram: int) -> DataFrame:
    """``docs`` with the fingerprint ``__fp`` of each text, null for empty ones."""

    @tidied
    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            column = batch.column(batch.schema.get_field_index("text"))
            words, bounds = word_hashes(column)
            prints = [_print(gram_set(words[a:b], gram), t.as_py()) for a, b, t in zip(bounds[:-1], bounds[1:], column, strict=True)]
            yield batch.append_column("__fp", pa.array(prints, pa.binary()))

    kept = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema)
    return docs.mapInArrow(work, f"{kept}, __fp binary")


def signatures(docs: DataFrame, *, gram: int, bands: int, rows: int) -> DataFrame:
    """doc_id, fp (null for empty texts), bands (none without words)."""

    @tidied
    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        signer = Signer(bands, rows)
        for batch in slices(batches):
            column = batch.column("text")
            words, bounds = word_hashes(column)
            prints: list[bytes | None] = []
            signed: list[np.ndarray] = []
            for i, (a, b) in enumerate(zip(bounds[:-1], bounds[1:], strict=True)):
                grams = gram_set(words[a:b], gram)
                prints.append(_print(grams, None if len(grams) else column[i].as_py()))
                signed.append(signer(grams) if len(grams) else np.zeros(0, dtype=np.int64))
            ends = np.concatenate(([0], np.cumsum([len(s) for s in signed]))).astype(np.int32)
            values = np.concatenate(signed) if signed else np.zeros(0, np.int64)
            yield pa.record_batch([batch.column(0), pa.array(prints, pa.binary()), pa.ListArray.from_arrays(pa.array(ends), pa.array(values))], names=["doc_id", "fp", "bands"])

    return docs.select("doc_id", "text").mapInArrow(work, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, fp binary, bands array<long>")


def beside_group(rows: DataFrame, key: str, member: str, name: str, part: Column, whole: Callable[[str], Column]) -> DataFrame:
    """``rows`` with the aggregate ``name`` of their group: ``whole`` of the ``part`` of each salt.

    No task gets a group whole: its rows are dealt by the hash of ``member``, and
    the aggregate goes only to the salts that the group has.
    """
    dealt = rows.withColumn("__salt", F.pmod(F.xxhash64(member), F.lit(SALTS)).cast("int"))
    parts = dealt.groupBy(key, "__salt").agg(part.alias(name))
    known = parts.groupBy(key).agg(whole(name).alias(name), F.collect_set("__salt").alias("__salts"))
    return dealt.join(known.select(key, name, F.explode("__salts").alias("__salt")), [key, "__salt"]).drop("__salt")


def leaders(nodes: DataFrame) -> DataFrame:
    """leader, fp: for each bucket of several nodes, its nodes under the least of them."""
    placed = nodes.select("fp", F.explode("bands").alias("h"))
    buckets = placed.groupBy("h").agg(F.min("fp").alias("leader"), F.count("*").alias("n")).where("n > 1").select("h", "leader")
    return placed.join(buckets, "h").select("leader", "fp").distinct()


def gram_sets(docs: DataFrame, wanted: DataFrame, gram: int) -> DataFrame:
    """fp, grams of the wanted nodes (doc, fp), read again from a document of each."""

    @tidied
    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            words, bounds = word_hashes(batch.column("text"))
            keys, sets = [], []
            for key, a, b in zip(batch.column("fp").to_pylist(), bounds[:-1], bounds[1:], strict=True):
                grams = gram_set(words[a:b], gram)
                if len(grams) and fingerprint(grams) == key:  # ids may repeat with other texts
                    keys.append(key)
                    sets.append(grams.tobytes())
            yield pa.record_batch([pa.array(keys, pa.binary()), pa.array(sets, pa.binary())], names=["fp", "grams"])

    found = docs.select("doc_id", "text").join(wanted.hint("merge"), F.col("doc_id").eqNullSafe(F.col("doc"))).select("fp", "text")
    return found.mapInArrow(work, "fp binary, grams binary")


def overlaps(left: list[np.ndarray], right: list[np.ndarray]) -> np.ndarray:
    """Sizes of the intersections of every left with every right set, by matrix products over n-grams."""
    both = np.concatenate([*left, *right])
    owner = np.repeat(np.arange(len(left) + len(right)), [len(x) for x in (*left, *right)])
    order = np.argsort(both, kind="stable")
    both, owner = both[order], owner[order]
    new = np.concatenate(([True], both[1:] != both[:-1]))
    column = np.cumsum(new) - 1
    shared = (np.bincount(column) > 1)[column]  # an n-gram of one set meets no other
    owner, column = owner[shared], np.unique(column[shared], return_inverse=True)[1]
    out = np.zeros((len(left), len(right)), dtype=np.float32)
    bounds = np.searchsorted(column, np.arange(0, (column[-1] + 1 if len(column) else 0) + PIECE, PIECE))
    for k, (a, b) in enumerate(zip(bounds[:-1], bounds[1:], strict=True)):
        if a == b:
            continue
        cells = np.zeros((len(left) + len(right), int(column[b - 1]) - k * PIECE + 1), dtype=np.float32)
        cells[owner[a:b], column[a:b] - k * PIECE] = 1
        out += cells[: len(left)] @ cells[len(left) :].T
    return out


def linked(left: list[np.ndarray], right: list[np.ndarray], threshold: float) -> np.ndarray:
    a, b = np.array([len(x) for x in left])[:, None], np.array([len(x) for x in right])[None, :]
    common = overlaps(left, right).astype(np.float64)
    return common >= threshold * (a + b - common) - 1e-9


def _compare(threshold: float):
    """The links of one block pair: fp, links (weighted by copies), label (least node of its local component)."""

    def work(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows: dict[tuple[int, bytes], dict] = {}
        for batch in batches:
            for r in batch.to_pylist():
                rows[r["side"], r["fp"]] = r
        leader, alone = key[0].as_py(), key[1].as_py() == key[2].as_py()
        ordered = [rows[k] for k in sorted(rows)]
        left = [r for r in ordered if r["side"] == 0]
        right = left if alone else [r for r in ordered if r["side"] == 1]
        if not left or not right:
            return
        sets = [[np.frombuffer(r["grams"], dtype=np.uint64) for r in side] for side in (left, right)]
        links = linked(*sets, threshold)
        if alone:
            np.fill_diagonal(links, False)
        pairs = np.argwhere(links)
        counts = {r["fp"]: 0 for r in (*left, *right)}
        parent = {r["fp"]: r["fp"] for r in (*left, *right)}

        def root(x: bytes) -> bytes:
            while parent[x] != x:
                parent[x] = parent[parent[x]]
                x = parent[x]
            return x

        owned = [set(r["leaders"]) for r in left], [set(r["leaders"]) for r in right]
        single = len({tuple(sorted(x)) for side in owned for x in side}) == 1  # all share all leaders
        first = min(owned[0][0]) if single else None
        for i, j in pairs.tolist():
            a, b = left[i], right[j]
            x, y = root(a["fp"]), root(b["fp"])
            if x != y:
                parent[max(x, y)] = min(x, y)
            if (first if single else min(owned[0][i] & owned[1][j])) == leader:
                counts[a["fp"]] += b["copies"]
                if not alone:
                    counts[b["fp"]] += a["copies"]
        keys = [k for k in counts if counts[k] or root(k) != k]
        yield pa.record_batch([pa.array(keys, pa.binary()), pa.array([counts[k] for k in keys], pa.int64()), pa.array([root(k) for k in keys], pa.binary())], names=["fp", "links", "label"])

    return work


def block_pairs(members: DataFrame, block: int) -> DataFrame:
    """A row for each block pair that a node takes part in: i, j and the node's side."""
    n = F.ceil(F.col("size") / block).cast("int")
    own = F.pmod(F.xxhash64("fp"), n.cast("long")).cast("int")
    each = F.explode(F.sequence(F.lit(0), n - 1)).alias("other")
    return members.withColumn("own", own).select("*", each).select(
        "leader", "fp", "copies", "leaders", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), (F.col("own") > F.col("other")).cast("int").alias("side")
    )


def connected_components(edges: DataFrame) -> DataFrame:
    """u, v: every node of the edges but the roots, with the least node of its component.

    Large star: a node's greater neighbours move to its least neighbour; small
    star: its lesser ones do.  Rounds grow with the logarithm of the size; each
    is written to the checkpoint folder.
    """
    beside_least = lambda e: beside_group(e, "u", "v", "m", F.min("v"), F.min)
    edges = materialise(edges.where("u != v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
    while True:
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        edges = beside_least(both).where("v > u").select(F.col("v").alias("u"), F.least("u", "m").alias("v"))
        # a node's least neighbour stays its own, the others move to it
        edges = materialise(beside_least(edges).select(F.when(F.col("v") != F.col("m"), F.col("v")).otherwise(F.col("u")).alias("u"), F.col("m").alias("v")).distinct())
        # done when every node points at one root and no root points anywhere
        total, sources = edges.agg(F.count("*"), F.count_distinct("u")).first()
        if total == sources and edges.select(F.col("v").alias("u")).distinct().join(edges, "u", "left_semi").isEmpty():
            return edges


def jaccard_join(docs: DataFrame, **options) -> DataFrame:
    """doc_id, class_id, n_links: one row a document.

    ``n_links`` counts the other documents whose n-gram sets have a Jaccard
    similarity of at least ``threshold``, copies included; ``class_id`` is the
    least doc_id that links lead to.  Null and empty texts stand alone; texts
    without a word link to the same text only.  A class of rows without any id
    has a null class_id.  Repeated rows are copies.  Other columns are ignored.
    """
    return classes(docs, **options).select("doc_id", "class_id", "n_links")


def classes(docs: DataFrame, *, threshold: float = THRESHOLD, gram: int = GRAM, recall: float = 0.999, block: int = BLOCK) -> DataFrame:
    """``jaccard_join`` with each row's fingerprint ``fp`` and that of its class's head: the least doc_id, then the least fingerprint."""
    bands, rows = choose_bands(threshold, recall)
    signed = materialise(signatures(docs, gram=gram, bands=bands, rows=rows))
    nodes = materialise(signed.where("fp is not null").groupBy("fp", "bands").agg(F.count("*").alias("copies"), F.min("doc_id").alias("doc")))
    led = materialise(leaders(nodes))
    mine = led.groupBy("fp").agg(F.collect_set("leader").alias("leaders"))  # at most one a band
    wanted = mine.join(nodes.select("fp", "doc", "copies"), "fp")
    members = beside_group(led, "leader", "fp", "size", F.count("*"), F.sum).join(wanted.drop("doc"), "fp")
    sets = gram_sets(docs, wanted.select("doc", "fp"), gram)
    work = block_pairs(members, block).join(sets, "fp").select("leader", "i", "j", "side", "fp", "copies", "leaders", "grams")
    found = materialise(work.groupBy("leader", "i", "j").applyInArrow(_compare(threshold), "fp binary, links long, label binary"))
    roots = connected_components(found.select(F.col("fp").alias("u"), F.col("label").alias("v")))
    links = found.groupBy("fp").agg(F.sum("links").alias("links"))
    placed = nodes.select("fp", "copies", "doc").join(links, "fp", "left").join(roots.select(F.col("u").alias("fp"), F.col("v").alias("root")), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    head = F.min(F.when(F.col("doc").isNotNull(), F.struct("doc", "fp")))
    known = beside_group(placed, "root", "fp", "least", head, F.min).select("fp", F.col("least.doc").alias("class_id"), F.col("least.fp").alias("head"), (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"))
    return signed.select("doc_id", "fp").join(known, "fp", "left").select("doc_id", "fp", "head", F.when(F.col("fp").isNull(), F.col("doc_id")).otherwise(F.col("class_id")).alias("class_id"), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"))


def keep_one(docs: DataFrame, *, gram: int = GRAM, **options) -> DataFrame:
    """``docs`` with one document of each class, the one with the least doc_id; rows without an id stay.

    An id may repeat with other texts: each text is judged by its own class.  An
    id's empty texts are copies.
    """
    head = F.col("doc_id").isNull() | ((F.col("doc_id") == F.col("class_id")) & (F.col("fp").isNull() | (F.col("fp") == F.col("head"))))
    judged = materialise(classes(docs, gram=gram, **options).select("doc_id", F.coalesce(head, F.lit(False)).alias("kept"), F.when(F.col("doc_id").isNotNull(), F.col("fp")).alias("fp")))
    ids = materialise(judged.groupBy("doc_id").agg(F.count("*").alias("n"), F.max("kept").alias("kept")).where("kept"))
    own = lambda rows, ids: rows.join(ids.hint("merge"), rows["doc_id"].eqNullSafe(ids["doc_id"]), "left_semi")
    once = own(docs, ids.where("n = 1 or doc_id is null"))
    repeated = ids.where("n > 1 and doc_id is not null")
    if repeated.isEmpty():
        return once
    heads = judged.where("kept and doc_id is not null").select("doc_id", "fp").distinct()
    rows = with_prints(own(docs, repeated), gram)
    of_heads = rows.join(heads.hint("merge"), (rows["doc_id"] == heads["doc_id"]) & rows["__fp"].eqNullSafe(heads["fp"]), "left_semi")
    return once.unionByName(of_heads.dropDuplicates(["doc_id", "__fp"]).drop("__fp"))
