"""Hierarchical language identification (operator 8).

A linear support vector machine per family (one against the rest) names the
family; inside a family one machine per pair of languages votes.  Features are
hashed letter 1-, 2- and 3-grams, as shares of a text's n-grams.  A score is
then a mean of table look-ups over the text's n-grams, so whole texts of any
length are scored in pieces with bounded memory and no shuffle.

The machines learn from a bounded sample of labelled rows (``sample_rows`` per
language, drawn by a hash of the id); their size depends on nothing else.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import held_out, slices, texts_of, tidied, tidy

#: Language codes of the families that share close relatives.
FAMILIES = {
    "germanic": "en de nl sv da no nb nn is fy lb af yi",
    "romance": "fr es it pt ro ca gl oc la",
    "slavic": "ru uk be pl cs sk sl hr sr bs bg mk",
    "baltic": "lt lv",
    "celtic": "ga gd cy br",
    "uralic": "fi et hu",
    "turkic": "tr az kk uz ky tk tt",
    "indic": "hi bn ur mr gu pa ne si",
    "iranian": "fa ku ps tg",
    "semitic": "ar he mt am",
    "sinitic": "zh yue",
    "japonic": "ja",
    "koreanic": "ko",
    "dravidian": "ta te kn ml",
    "austronesian": "id ms tl jv",
    "hellenic": "el",
}
UNDETERMINED = "und"
BITS = 12
SAMPLE_ROWS = 300
#: Code points a scoring step holds at once.
PIECE = 1 << 18
_SPACE = 32
#: The constant feature behind a machine's bias.
_BIAS = 0.1


def family_of(language: str) -> str:
    """Its family, or for an unknown code a family of its own."""
    base = language.lower().replace("_", "-").split("-")[0]
    return next((k for k, v in FAMILIES.items() if base in v.split()), f"only-{language}")


class _Letters:
    """Which code points are letters; built once per worker."""

    table: np.ndarray | None = None

    @classmethod
    def of(cls, codes: np.ndarray) -> np.ndarray:
        if cls.table is None:
            cls.table = np.fromiter((chr(i).isalpha() for i in range(0x110000)), dtype=bool, count=0x110000)
        return cls.table[codes]


def _codes(text: str) -> np.ndarray:
    """Lower-cased letters, all else as blanks, framed by blanks."""
    codes = np.frombuffer(f" {text.lower()} ".encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
    return np.where(_Letters.of(codes), codes, np.uint32(_SPACE))


def _grams(codes: np.ndarray, bits: int) -> Iterator[np.ndarray]:
    """Hashed n-grams of each order that hold a letter, each order in a third of the table's space."""
    blank = codes == _SPACE
    value, empty = codes * np.uint32(0x9E3779B1), blank
    for n, salt in enumerate((0x85EBCA6B, 0xC2B2AE35, 0x27D4EB2F)):
        if n:
            value = value[:-1] * np.uint32(31) + codes[n:] * np.uint32(0x9E3779B1)
            empty = empty[:-1] & blank[n:]
        mixed = (value ^ np.uint32(salt)) * np.uint32(0x85EBCA77)
        mixed ^= mixed >> np.uint32(15)
        index = (mixed * np.uint32(0xC2B2AE3D)) >> np.uint32(32 - bits)
        yield np.where(empty, np.uint32(1 << bits), index)  # the last row of a table is nil


def profile(text: str, bits: int = BITS) -> np.ndarray | None:
    """Shares of hashed n-grams, of unit length; None without a letter."""
    codes = _codes(text)
    if (codes == _SPACE).all():
        return None
    counts = np.zeros((1 << bits) + 1)
    for index in _grams(codes, bits):
        counts += np.bincount(index, minlength=len(counts))
    counts = counts[:-1]
    return (counts / counts.sum()).astype(np.float32)


@dataclass
class Machine:
    """Linear support vector machine; ``slope`` turns a margin into a probability."""

    weights: np.ndarray
    bias: float
    slope: float = 1.0


def train_machine(x: np.ndarray, y: np.ndarray, *, cost: float = 10.0, rounds: int = 30, seed: int = 7) -> Machine:
    """Squared-hinge machine by dual coordinate descent; y is +1 or -1."""
    share = np.where(y > 0, (y > 0).sum(), (y < 0).sum())
    c = cost * len(y) / (2 * np.maximum(share, 1))
    norms = np.einsum("ij,ij->i", x, x) + _BIAS**2 + 1 / (2 * c)
    w, bias, alpha, random = np.zeros(x.shape[1], dtype=x.dtype), 0.0, np.zeros(len(y)), np.random.default_rng(seed)
    for _ in range(rounds):
        moved = 0.0
        for i in random.permutation(len(y)):
            step = (1 - y[i] * (x[i] @ w + bias) - alpha[i] / (2 * c[i])) / norms[i]
            new = max(0.0, alpha[i] + step)
            if new != alpha[i]:
                w += x.dtype.type((new - alpha[i]) * y[i]) * x[i]
                bias += (new - alpha[i]) * y[i] * _BIAS**2
                moved = max(moved, abs(new - alpha[i]) * norms[i])
                alpha[i] = new
        if moved < 1e-3:
            break
    return Machine(w, float(bias), float(4.0 / max(np.median(np.abs(x @ w + bias)), 1e-9)))


@dataclass
class Model:
    """All machines side by side: ``table`` has a column for each."""

    bits: int
    scale: float
    families: list[str]
    languages: dict[str, list[str]]
    columns: list[tuple[str, str]]
    table: np.ndarray
    bias: np.ndarray
    slope: np.ndarray

    def score(self, texts: list[str]) -> list[tuple[str, float]]:
        """(language, score) of whole texts; ``und`` and 0 without a letter."""
        totals = np.zeros((len(texts), len(self.columns) + 1))
        parts, size, owner, cut = [], 0, [], []

        def add() -> None:
            codes, ends = np.concatenate(parts), np.cumsum([len(p) for p in parts])
            starts = ends - [len(p) for p in parts]
            overlap = (starts[np.array(cut)] + PIECE)[:, None] + np.arange(2)
            for n, index in enumerate(_grams(codes, self.bits)):
                if not len(index):
                    continue
                for k in range(1, n + 1):  # n-grams across two texts count as nil
                    index[ends[:-1] - k] = 1 << self.bits
                index[overlap[overlap < len(index)]] = 1 << self.bits  # the next piece has these
                sums = np.add.reduceat(self.table[index], np.minimum(starts, len(index) - 1), axis=0)
                np.add.at(totals, owner, sums)

        for row, text in enumerate(texts):
            codes = _codes(text)
            for at in range(0, max(len(codes) - 2, 1), PIECE):  # neighbours overlap so that no n-gram is lost
                parts.append(codes[at : at + PIECE + 2])
                owner.append(row)
                cut.append(at + PIECE < len(codes) - 2)
                size += len(parts[-1])
                if size >= PIECE:
                    add()
                    parts, owner, cut, size = [], [], [], 0
        if parts:
            add()
        count = totals[:, -1]
        margins = totals[:, :-1] / np.maximum(count, 1)[:, None] * self.scale + self.bias
        chance = 1 / (1 + np.exp(-np.clip(margins * self.slope, -30, 30)))
        return [self._decide(chance[i]) if count[i] else (UNDETERMINED, 0.0) for i in range(len(texts))]

    def _decide(self, chance: np.ndarray) -> tuple[str, float]:
        by = dict(zip(self.columns, chance.tolist(), strict=True))
        if len(self.families) > 1:
            odds = {f: by["family", f] for f in self.families}
            family = max(self.families, key=lambda f: odds[f])
            sure = odds[family] / sum(odds.values())
        else:
            family, sure = self.families[0], 1.0
        own = self.languages[family]
        if len(own) == 1:
            return own[0], sure
        votes, odds = dict.fromkeys(own, 0), dict.fromkeys(own, 0.0)
        for a, b in combinations(own, 2):
            p = by[a, b]
            votes[a if p >= 0.5 else b] += 1
            odds[a] += p
            odds[b] += 1 - p
        best = max(own, key=lambda x: (votes[x], odds[x]))
        return best, sure * odds[best] / (len(own) - 1)


def training_profiles(labelled: DataFrame, *, sample_rows: int = SAMPLE_ROWS, bits: int = BITS) -> tuple[np.ndarray, np.ndarray]:
    """Languages and profiles of about ``sample_rows`` labelled rows per language, by a hash of the id.

    One pass over ids and labels counts, one reads the drawn rows.  What comes to
    the driver is bounded by rows, languages and table size, not by the corpus.
    """
    known = labelled.where(F.col("lang").isNotNull() & (F.col("lang") != UNDETERMINED) & F.col("text").isNotNull()).select("doc_id", "text", "lang")
    counts = {r["lang"]: r["n"] for r in known.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if not counts:
        return np.zeros(0, dtype=object), np.zeros((0, 1 << bits), dtype=np.float32)
    draw = F.pmod(F.xxhash64(F.col("doc_id"), F.lit("language sample")), F.lit(1_000_000)).cast("double") / 1_000_000
    keep = F.lit(False)
    for language, n in counts.items():
        keep = keep | ((F.col("lang") == language) & (draw < sample_rows / n))

    @tidied
    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            languages, vectors = [], []
            for language, text in zip(batch.column(1).to_pylist(), texts_of(batch), strict=True):
                vector = profile(text, bits)
                if vector is not None:
                    languages.append(language)
                    vectors.append(vector.tobytes())
            yield pa.record_batch([pa.array(languages, pa.string()), pa.array(vectors, pa.binary())], names=["lang", "profile"])

    rows = known.where(keep).select("text", "lang").mapInArrow(work, "lang string, profile binary").toArrow().combine_chunks()
    languages = np.array(rows.column("lang").to_pylist(), dtype=object)
    profiles = np.stack([np.frombuffer(p.as_buffer(), dtype=np.float32) for p in rows.column("profile")]) if len(languages) else np.zeros((0, 1 << bits), dtype=np.float32)
    order = np.lexsort((profiles.sum(axis=1), profiles @ np.arange(1 << bits, dtype=np.float32), languages.astype(str)))  # however the rows come
    return languages[order], profiles[order]


def train(labelled: DataFrame, *, sample_rows: int = SAMPLE_ROWS, bits: int = BITS) -> Model | None:
    """None if no labelled row has a letter."""
    languages, x = training_profiles(labelled, sample_rows=sample_rows, bits=bits)
    if not len(languages):
        return None
    x *= np.float32(np.sqrt(1.0 * (1 << bits)))
    names = sorted(set(languages.tolist()))
    groups: dict[str, list[str]] = {}
    for name in names:
        groups.setdefault(family_of(name), []).append(name)
    families = sorted(groups)
    columns, machines = [], []
    if len(families) > 1:
        family = np.array([family_of(k) for k in languages.tolist()])
        for f in families:
            columns.append(("family", f))
            machines.append(train_machine(x, np.where(family == f, 1.0, -1.0)))
    for f in families:
        for a, b in combinations(groups[f], 2):
            own = (languages == a) | (languages == b)
            columns.append((a, b))
            machines.append(train_machine(x[own], np.where(languages[own] == a, 1.0, -1.0)))
    table = np.zeros(((1 << bits) + 1, len(machines) + 1), dtype=np.float32)
    for k, m in enumerate(machines):
        table[:-1, k] = m.weights
    table[:-1, -1] = 1
    del x
    tidy()  # the driver's Python shares its memory with the JVM
    return Model(bits, float(np.sqrt(1.0 * (1 << bits))), families, groups, columns, table, np.array([m.bias for m in machines]), np.array([m.slope for m in machines]))


def identify(docs: DataFrame, model: Model | None) -> DataFrame:
    """All columns of ``docs`` with ``lang_pred`` and ``score``; columns of these names are replaced.

    Reads the text alone.  Null, empty and letterless texts, and all texts where
    nothing could be learned, are ``und`` with score 0.  Equal texts get the same
    language, and scores that agree to single precision.
    """
    docs = docs.drop("lang_pred", "score")

    @tidied
    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            found = model.score(texts_of(batch)) if model else [(UNDETERMINED, 0.0)] * batch.num_rows
            yield batch.append_column("lang_pred", pa.array([x[0] for x in found], pa.string())).append_column("score", pa.array([min(1.0, max(0.0, x[1])) for x in found], pa.float64()))

    kept = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema)
    return docs.mapInArrow(work, f"{kept}, lang_pred string, score double")


def lettered(docs: DataFrame) -> DataFrame:
    """The rows whose text has a letter, as ``profile`` tells it."""

    @tidied
    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            yield batch.filter(pa.array([bool((_codes(t) != _SPACE).any()) for t in texts_of(batch)], pa.bool_()))

    return docs.mapInArrow(work, docs.schema)


def training_rows(docs: DataFrame, modulus: int = 4, remainder: int = 2) -> DataFrame:
    """The rows that may be learned from."""
    return docs.where(~held_out(F.col("doc_id"), modulus, remainder))
