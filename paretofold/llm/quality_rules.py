"""Quality rules with adaptive thresholds (operator 5).

Counts of the whole text -> rates -> a mergeable quantile sketch of each rate per
language and source -> an upper (and for word length a lower) fence from the
sketch's quartiles -> fences joined back to the rows.

The sketch of a group is a count per bucket.  Buckets are exact below
``2 ** SIGNIFICANT`` and keep ``SIGNIFICANT`` leading bits above, so a quantile
is off by at most 1 / 2**(SIGNIFICANT - 1) of itself, sketches merge by adding,
and map-side aggregation does most of it.  All of it is integer arithmetic.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import bytes_of, materialise, slices, tidied

SIGNIFICANT = 6
RUN = 5
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_upper")
_SYMBOLS = b"#*$%&|<>"
_NOT_SYMBOLS = bytes(b for b in range(256) if b not in _SYMBOLS)
_NOT_UPPER = bytes(b for b in range(256) if not 65 <= b <= 90)
_INSIDE = bytes(range(0x80, 0xC0))  # continuation bytes: a code point each less
_SPACE = b" \t\n\x0b\x0c\r"


@dataclass(frozen=True)
class Rule:
    """A rate in thousandths and how far from the quartiles it may lie.

    The upper fence is q3 + reach * max(q3 - q1, slack), the lower one, if any,
    q1 - reach * max(q3 - q1, slack).
    """

    name: str
    top: str
    bottom: str
    slack: int
    reach: int = 3
    lower: bool = False


RULES = (
    Rule("symbol_rate", "n_symbols", "word_chars", 10),
    Rule("repeat_rate", "n_repeat_words", "n_words", 40),
    Rule("dup_line_rate", "n_dup_lines", "n_lines", 100),
    Rule("upper_rate", "n_upper", "word_chars", 80),
    Rule("word_length", "word_chars", "n_words", 900, lower=True),
)


def repeated_words(texts: list[list[bytes]], run: int = RUN) -> list[int]:
    """For each text, its words inside a run of ``run`` words that the text has twice or more."""
    ids: dict[bytes, int] = {}
    sizes = np.array([len(w) for w in texts], dtype=np.int64)
    total = int(sizes.sum())
    if total < run:
        return [0] * len(texts)
    words = np.fromiter((ids.setdefault(w, len(ids)) for x in texts for w in x), dtype=np.int64, count=total)
    doc = np.repeat(np.arange(len(texts)), sizes)

    def joined(a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Equal numbers for equal pairs; exact, no hashing."""
        return np.unique(a * (int(b.max()) + 1) + b, return_inverse=True)[1].astype(np.int64)

    starts = np.flatnonzero(doc[: total - run + 1] == doc[run - 1 :])
    if not len(starts):
        return [0] * len(texts)
    key = joined(doc[starts], words[starts])
    for k in range(1, run):
        key = joined(key, words[starts + k])
    again = starts[np.bincount(key)[key] > 1]
    cover = np.zeros(total + 1, dtype=np.int64)
    np.add.at(cover, again, 1)
    np.add.at(cover, again + run, -1)
    return np.bincount(doc, weights=np.cumsum(cover[:-1]) > 0, minlength=len(texts)).astype(int).tolist()


def document_counts(docs: DataFrame) -> DataFrame:
    """All columns of ``docs`` but the text, and ``COUNTS`` of the whole text (null: no words).

    Words are parted by ASCII white space; lines by line feeds; a line counts if
    it has a word.
    """
    kept = [c for c in docs.columns if c not in ("text", *COUNTS)]

    @tidied
    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            texts = bytes_of(batch)
            split = [t.split() for t in texts]
            rows = []
            for text, words in zip(texts, split, strict=True):
                solid = text.translate(None, _INSIDE)
                lines = [x for x in text.split(b"\n") if x.strip(_SPACE)]
                rows.append((len(words), len(solid.translate(None, _SPACE)), len(text.translate(None, _NOT_SYMBOLS)), len(lines) - len(set(lines)), len(lines), len(text.translate(None, _NOT_UPPER))))
            columns = dict(zip(("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_lines", "n_upper"), zip(*rows, strict=True), strict=True)) if rows else {}
            columns["n_repeat_words"] = repeated_words(split)
            yield pa.record_batch([*(batch.column(c) for c in kept), *(pa.array(columns[c], pa.int64()) for c in COUNTS)], names=[*kept, *COUNTS])

    schema = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema if f.name in kept] + [f"{c} long" for c in COUNTS])
    return docs.select(*[F.col(f"`{c}`") for c in kept], "text").mapInArrow(work, schema)


def rate(rule: Rule):
    return F.when(F.col(rule.bottom) > 0, F.expr(f"(`{rule.top}` * 1000L) div `{rule.bottom}`"))


def bucket(value):
    """The least value of the bucket: ``SIGNIFICANT`` leading bits are kept."""
    drop = F.greatest(F.length(F.bin(value)) - SIGNIFICANT, F.lit(0))
    return F.call_function("shiftleft", F.call_function("shiftright", value, drop), drop)


def sketch(counts: DataFrame, by: list[str]) -> DataFrame:
    """by..., rule, bucket, n: one sketch per group and rule; sketches of parts merge by summing n."""
    rates = F.explode(F.array(*[F.struct(F.lit(r.name).alias("rule"), rate(r).alias("value")) for r in RULES])).alias("r")
    flat = counts.select(*by, rates).where("r.value is not null")
    return flat.groupBy(*by, F.col("r.rule").alias("rule"), bucket(F.col("r.value")).alias("bucket")).agg(F.count("*").alias("n"))


def merge_sketches(*sketches: DataFrame) -> DataFrame:
    out = sketches[0]
    for more in sketches[1:]:
        out = out.unionByName(more)
    keys = [c for c in out.columns if c != "n"]
    return out.groupBy(*keys).agg(F.sum("n").alias("n"))


def fences(sketches: DataFrame, by: list[str]) -> DataFrame:
    """by... and one struct column per rule with its low and high fence; one row a group."""
    own = [*by, "rule"]
    up_to = F.sum("n").over(Window.partitionBy(*own).orderBy("bucket"))
    of = F.sum("n").over(Window.partitionBy(*own))
    quartiles = sketches.select(*own, "bucket", up_to.alias("c"), of.alias("t")).groupBy(*own).agg(
        F.min(F.when(F.col("c") * 4 >= F.col("t"), F.col("bucket"))).alias("q1"),
        F.min(F.when(F.col("c") * 4 >= F.col("t") * 3, F.col("bucket"))).alias("q3"),
    )

    def fence(r: Rule):
        spread = F.greatest(F.col("q3") - F.col("q1"), F.lit(r.slack)) * r.reach
        return F.struct((F.col("q1") - spread if r.lower else F.lit(None).cast("long")).alias("low"), (F.col("q3") + spread).alias("high"))

    return quartiles.groupBy(*by).agg(*[F.first(F.when(F.col("rule") == r.name, fence(r)), ignorenulls=True).alias(f"__fence_{r.name}") for r in RULES])


def base_failed():
    return (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))


def apply_rules(docs: DataFrame, *, by: tuple[str, ...] = ("lang", "source")) -> DataFrame:
    """All columns of ``docs`` but the text, ``COUNTS``, base_failed, kept and ``broken`` (names of broken rules).

    Groups with null keys are groups like any other.  A text without words
    breaks no adaptive rule but fails the base rule.
    """
    names = [f"__by{i}" for i in range(len(by))]
    counts = document_counts(docs.drop("base_failed", "kept", "broken"))
    counts = materialise(counts.withColumns(dict(zip(names, map(F.col, by), strict=True))))
    limits = fences(sketch(counts, names), names)
    same = F.lit(True)
    for n in names:
        same = same & counts[n].eqNullSafe(limits[n])
    joined = counts.join(limits, same, "left").drop(*(limits[n] for n in names))
    broken = F.filter(F.array(*[F.when((rate(r) > F.col(f"__fence_{r.name}.high")) | F.coalesce(rate(r) < F.col(f"__fence_{r.name}.low"), F.lit(False)), F.lit(r.name)) for r in RULES]), lambda x: x.isNotNull())
    return joined.withColumns({"base_failed": base_failed(), "broken": broken}).withColumn("kept", ~F.col("base_failed") & (F.size("broken") == 0)).drop(*names, *[f"__fence_{r.name}" for r in RULES])


def _sql() -> str:
    """The same in DuckDB."""
    words = r"regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')"
    rates = " UNION ALL ".join(f"SELECT lang, source, '{r.name}' AS rule, ({r.top} * 1000) // {r.bottom} AS v FROM c WHERE {r.bottom} > 0" for r in RULES)
    kept = " AND ".join(f"coalesce(({r.top} * 1000) // nullif({r.bottom}, 0) <= (SELECT q3 + {r.reach} * greatest(q3 - q1, {r.slack}) FROM q WHERE q.rule = '{r.name}' AND q.lang IS NOT DISTINCT FROM c.lang AND q.source IS NOT DISTINCT FROM c.source), true)" + (f" AND coalesce(({r.top} * 1000) // nullif({r.bottom}, 0) >= (SELECT q1 - {r.reach} * greatest(q3 - q1, {r.slack}) FROM q WHERE q.rule = '{r.name}' AND q.lang IS NOT DISTINCT FROM c.lang AND q.source IS NOT DISTINCT FROM c.source), true)" if r.lower else "") for r in RULES)
    return rf"""
WITH d AS (SELECT doc_id, lang, source, coalesce(text, '') AS text, {words} AS w FROM documents),
runs AS (SELECT doc_id, i, array_to_string(w[i:i + {RUN - 1}], ' ') AS run FROM d, unnest(range(1, len(w) - {RUN - 2})) AS r(i)),
again AS (SELECT doc_id, run FROM runs GROUP BY ALL HAVING count(*) > 1),
rep AS (SELECT doc_id, count(DISTINCT p) AS n FROM runs JOIN again USING (doc_id, run), unnest(range(i, i + {RUN})) AS r(p) GROUP BY doc_id),
ln AS (SELECT doc_id, count(*) AS n, count(DISTINCT line) AS u FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM d) WHERE regexp_matches(line, '[^\x20\x09-\x0D]') GROUP BY doc_id),
c AS (SELECT d.doc_id, lang, source, len(w)::BIGINT AS n_words, length(array_to_string(w, ''))::BIGINT AS word_chars,
      length(regexp_replace(text, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols, coalesce(ln.n - ln.u, 0)::BIGINT AS n_dup_lines,
      coalesce(rep.n, 0)::BIGINT AS n_repeat_words, coalesce(ln.n, 0)::BIGINT AS n_lines, length(regexp_replace(text, '[^A-Z]', '', 'g'))::BIGINT AS n_upper
      FROM d LEFT JOIN rep USING (doc_id) LEFT JOIN ln USING (doc_id)),
r AS ({rates}),
s AS (SELECT lang, source, rule, (v >> greatest(length(bin(v)) - {SIGNIFICANT}, 0)) << greatest(length(bin(v)) - {SIGNIFICANT}, 0) AS b, count(*) AS n FROM r GROUP BY ALL),
k AS (SELECT lang, source, rule, b, sum(n) OVER (PARTITION BY lang, source, rule ORDER BY b) AS c, sum(n) OVER (PARTITION BY lang, source, rule) AS t FROM s),
q AS (SELECT lang, source, rule, min(b) FILTER (c * 4 >= t) AS q1, min(b) FILTER (c * 4 >= t * 3) AS q3 FROM k GROUP BY ALL)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
       n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed,
       NOT (n_words < 10 OR 100 * n_repeat_words > 20 * n_words) AND {kept} AS kept
FROM c
"""


ORACLE_SQL = _sql()
