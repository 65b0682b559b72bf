"""Personal data by weak supervision (operator 2), in DataFrame functions only.

Candidates of every kind come from patterns over the whole text.  Labelers of
three families vote on each candidate (+1, -1, or 0 to abstain): a format check,
a gazetteer, and the words around it.  Votes meet as counts per voting pattern,
a table of bounded size; expectation maximisation on it estimates each
labeler's reliability, and a logistic span classifier learns the resulting
soft labels over votes and span shape.  The classifier's weights return to the
plan as one column expression.

Candidates that pass a kind's format check are the base spans and always stay;
the classifier decides on all others.
"""

from __future__ import annotations

import math
from dataclasses import dataclass
from itertools import product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialise

#: Code points before a span that context labelers look at.
CONTEXT = 32
#: A span's added to the text's if the classifier is this sure.
ACCEPT = 0.5
#: Prefix sums over spans go by chunks of so many.
CHUNK = 256

# All quantifiers that may run long are possessive and all starts are anchored at
# the first character that could begin a match, so that matching is linear and
# never recurses; leftmost matches are the same.
_LOCAL = "[A-Za-z0-9._%+-]"
PATTERNS = {
    "email": rf"(?:\G|(?<!{_LOCAL})){_LOCAL}++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"(?<![0-9])[0-9](?:[\x20-]?+[0-9]){12}(?:[\x20-]?+[0-9])*+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
    # beyond the base kinds' own patterns
    "email_spelt": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9][A-Za-z0-9._%+-]{0,63}+\x20?[\[(]\x20?at\x20?[\])]\x20?[A-Za-z0-9-]{1,63}+(?:\x20?[\[(]\x20?dot\x20?[\])]\x20?[A-Za-z0-9-]{1,63}+)++",
    "phone_local": r"(?<![0-9+().\x20-])\([0-9]{3}\)\x20?[0-9]{3}-[0-9]{4}(?![0-9])|(?<![0-9+().\x20-])[0-9]{3}-[0-9]{3}-[0-9]{4}(?![0-9-])",
    "secret": r"(?i)\b(?:token|api[_-]?key|secret|passw(?:or)?d)\x20?[=:]\x20?(?:[\"'][^\"'\s]{8,}+[\"']|[^\"'\s]{8,}+)",
}
KIND = {"email_spelt": "email", "phone_local": "phone"}
#: Kinds in the order in which spans are listed.
ORDER = ("email", "ip", "card", "phone", "secret")
BASE = ORDER[:4]
#: What a text must hold for a pattern to be tried.
NEEDS = {"email": "@", "phone": "+"}

#: Words that speak for and against a kind when they stand before a span, lower case.
FOR = {
    "email": "e-mail|email|mail|contact|write to|courriel|correo|kontakt",
    "ip": r"\bip\b|address|server|host|adresse",
    "card": "card|visa|mastercard|credit|debit|karte|carte|tarjeta",
    "phone": "phone|tel|call|mobile|fax|telefon|téléphone|teléfono",
    "secret": "key|token|secret|password|login",
}
AGAINST = {
    "email": "example|noreply",
    "ip": "version|release|section|chapter|§",
    "card": "isbn|order|invoice|serial|tracking|id:",
    "phone": "isbn|order|serial|version",
    "secret": "placeholder|example|dummy",
}
#: Gazetteers.  Endings of mail hosts, leading digits of card issuers, calling codes.
GAZETTEER = {
    "email": r"(?i)(?:\.|dot[\x20\])]*)(?:com|org|net|edu|gov|info|io|de|fr|es|uk|eu|it|nl|ch|at|be|pt|us|ca|mx|ar)$",
    "ip": r"^(?!0|10\.|127\.|169\.254\.|192\.168\.|2[4-9][0-9]\.|22[4-9]\.|23[0-9]\.)[0-9]{1,3}\.",
    "card": r"^(?:4|5[1-5]|2[2-7]|3[4-7]|3[068]|6[0-9])",
    "phone": r"^(?:\+(?:1|7|20|27|3[0-469]|4[0-9]|5[1-8]|6[0-6]|8[1246]|9[0-58])|\(?[2-9])",
    "secret": r"(?i)^(?:token|api[_-]?key|secret|passw(?:or)?d)",
}
_CANDIDATE = "struct<kind:string,start:int,end:int,base:boolean,v1:int,v2:int,v3:int,shape:int>"


def _located(text: Column, pattern: str, name: str) -> Column:
    """array of (start, end, match) of all matches, in code points."""
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    gaps = F.split(text, pattern, -1)
    parts = F.zip_with(F.slice(gaps, F.lit(1), F.size(found)), found, lambda g, m: F.struct(F.length(g).alias("g"), m.alias("m")))
    chunks = F.transform(F.sequence(F.lit(0), F.ceil(F.size(parts) / CHUNK).cast("int") - 1), lambda i: F.slice(parts, i * CHUNK + 1, CHUNK))
    size = lambda chunk: F.aggregate(chunk, F.lit(0), lambda n, x: n + x["g"] + F.length(x["m"]))
    heads = F.aggregate(chunks, F.array(F.lit(0)), lambda at, c: F.concat(at, F.array(F.element_at(at, -1) + size(c))))

    def spread(chunk: Column, at: Column) -> Column:
        start = F.struct(at.alias("at"), F.array().cast("array<struct<start:int,end:int,m:string>>").alias("out"))
        return F.aggregate(
            chunk,
            start,
            lambda done, x: F.struct(
                (done["at"] + x["g"] + F.length(x["m"])).alias("at"),
                F.concat(done["out"], F.array(F.struct((done["at"] + x["g"]).alias("start"), (done["at"] + x["g"] + F.length(x["m"])).alias("end"), x["m"].alias("m")))).alias("out"),
            ),
            lambda done: done["out"],
        )

    nothing = F.array().cast("array<struct<start:int,end:int,m:string>>")
    spans = F.flatten(F.zip_with(chunks, F.slice(heads, F.lit(1), F.size(chunks)), spread))
    has = text.rlike(pattern)
    if name in NEEDS:
        has = F.contains(text, F.lit(NEEDS[name])) & has
    return F.when(has, spans).otherwise(nothing)


def _digits(x: Column) -> Column:
    return F.regexp_replace(x, "[^0-9]", "")


def _luhn(digits: Column) -> Column:
    value = lambda i: F.substring(digits, F.length(digits) - i, F.lit(1)).cast("int")
    doubled = lambda d: F.when(d > 4, d * 2 - 9).otherwise(d * 2)
    total = F.aggregate(F.sequence(F.lit(0), F.length(digits) - 1), F.lit(0), lambda s, i: s + F.when(i % 2 == 1, doubled(value(i))).otherwise(value(i)))
    return total % 10 == 0


def well_formed(kind: str, match: Column) -> Column:
    """The format check of a base kind; of a secret, that its value mixes letters and digits."""
    digits = _digits(match)
    if kind == "ip":
        return F.forall(F.split(match, r"\."), lambda p: F.length(F.ltrim(p, F.lit("0"))).between(0, 3) & (F.coalesce(F.substring(F.ltrim(p, F.lit("0")), 1, 3).cast("int"), F.lit(0)) <= 255))
    if kind == "card":
        return F.length(digits).between(13, 19) & F.when(F.length(digits).between(13, 19), _luhn(digits)).otherwise(False)
    if kind == "phone":
        return F.length(digits).between(9, 15)
    if kind == "secret":
        return match.rlike("[0-9]") & match.rlike("(?i)[=:].*[a-z]")
    return F.lit(True)


def _vote(yes: Column, no: Column | None = None) -> Column:
    return F.when(yes, 1).when(F.lit(True) if no is None else no, -1).otherwise(0)


def candidates(text: Column) -> Column:
    """All candidates of a text with their votes: format, gazetteer, context."""

    def judge(kind: str, own: bool):
        def judged(s: Column) -> Column:
            before = F.lower(F.substring(text, F.greatest(s["start"] - CONTEXT, F.lit(0)) + 1, F.least(s["start"], F.lit(CONTEXT))))
            return F.struct(
                F.lit(kind).alias("kind"),
                s["start"].alias("start"),
                s["end"].alias("end"),
                (well_formed(kind, s["m"]) if own else F.lit(False)).alias("base"),
                _vote(well_formed(kind, s["m"])).alias("v1"),
                _vote(s["m"].rlike(GAZETTEER[kind])).alias("v2"),
                _vote(before.rlike(FOR[kind]), before.rlike(AGAINST[kind])).alias("v3"),
                F.least(F.floor(F.length(s["m"]) / 8), F.lit(4)).cast("int").alias("shape"),
            )

        return judged

    return F.concat(*[F.transform(_located(text, pattern, name), judge(KIND.get(name, name), name in BASE)) for name, pattern in PATTERNS.items()])


# ---------------------------------------------------------------- reliabilities and classifier

Pattern = tuple[str, int, int, int, int]  # kind, three votes, shape


@dataclass
class Supervision:
    prior: dict[str, float]
    #: chance of each vote of labeler k given that the span is (1) or isn't (0) personal data
    votes: list[dict[tuple[int, int], float]]

    def posterior(self, p: Pattern) -> float:
        yes, no = self.prior[p[0]], 1 - self.prior[p[0]]
        for k, v in enumerate(p[1:4]):
            yes *= self.votes[k][1, v]
            no *= self.votes[k][0, v]
        return yes / (yes + no) if yes + no else 0.5


def estimate_reliabilities(counts: dict[Pattern, int], rounds: int = 50) -> Supervision:
    """Expectation maximisation over voting patterns; labelers err independently given the truth.

    Start: a labeler is right four times in five.  Add-one smoothing keeps every
    chance positive, so kinds and votes that are rare stay undecided rather than sure.
    """
    kinds = {p[0] for p in counts} | set(ORDER)
    start = {(c, v): x for c in (0, 1) for v, x in ((1, 0.6 if c else 0.15), (-1, 0.15 if c else 0.6), (0, 0.25))}
    model = Supervision(dict.fromkeys(kinds, 0.5), [dict(start) for _ in range(3)])
    for _ in range(rounds):
        soft = {p: model.posterior(p) for p in counts}
        prior = {k: (1 + sum(n * soft[p] for p, n in counts.items() if p[0] == k)) / (2 + sum(n for p, n in counts.items() if p[0] == k)) for k in kinds}
        votes = []
        for k in range(3):
            table = {(c, v): 1.0 + 10 * start[c, v] for c, v in product((0, 1), (-1, 0, 1))}
            for p, n in counts.items():
                table[1, p[1 + k]] += n * soft[p]
                table[0, p[1 + k]] += n * (1 - soft[p])
            votes.append({(c, v): x / sum(table[c, w] for w in (-1, 0, 1)) for (c, v), x in table.items()})
        model = Supervision(prior, votes)
    return model


def _features(p: Pattern) -> list[str]:
    return ["bias", f"kind={p[0]}", *[f"v{k + 1}={v}" for k, v in enumerate(p[1:4])], f"shape={p[0]}/{p[4]}"]


def train_classifier(counts: dict[Pattern, int], supervision: Supervision, rounds: int = 300, rate: float = 1.0, decay: float = 1e-3) -> dict[str, float]:
    """Logistic weights by feature, fitted to the posteriors; each voting pattern weighs log(1 + n)."""
    weights: dict[str, float] = {}
    rows = [(_features(p), supervision.posterior(p), math.log1p(n)) for p, n in sorted(counts.items())]
    total = sum(r[2] for r in rows) or 1.0
    for _ in range(rounds):
        slope = {f: decay * w for f, w in weights.items()}
        for features, target, weight in rows:
            z = sum(weights.get(f, 0.0) for f in features)
            error = (1 / (1 + math.exp(-max(-30.0, min(30.0, z)))) - target) * weight / total
            for f in features:
                slope[f] = slope.get(f, 0.0) + error
        for f, s in slope.items():
            weights[f] = weights.get(f, 0.0) - rate * s
    return weights


def probability(weights: dict[str, float], c: Column) -> Column:
    """The classifier as an expression over a candidate."""

    def pick(column: Column, prefix: str) -> Column:
        out = F.lit(0.0)
        for name, w in sorted(weights.items()):
            if name.startswith(prefix):
                out = F.when(column == name[len(prefix) :], F.lit(w)).otherwise(out)
        return out

    z = F.lit(weights.get("bias", 0.0)) + pick(c["kind"], "kind=") + pick(F.concat_ws("/", c["kind"], c["shape"]), "shape=")
    for k in ("v1", "v2", "v3"):
        z = z + pick(c[k].cast("string"), f"{k}=")
    return 1 / (1 + F.exp(-z))


# ---------------------------------------------------------------- the operator


def find_candidates(docs: DataFrame) -> DataFrame:
    """All columns of ``docs`` but the text, and ``candidates``."""
    text = F.coalesce("text", F.lit(""))
    kept = [F.col(f"`{c}`") for c in docs.columns if c not in ("text", "candidates")]
    return docs.select(*kept, candidates(text).alias("candidates"))


def voting_patterns(found: DataFrame) -> dict[Pattern, int]:
    """Counts per kind, votes and shape: at most 5 * 27 * 5 rows, whatever the corpus."""
    each = found.where(F.size("candidates") > 0).select(F.explode("candidates").alias("c")).groupBy("c.kind", "c.v1", "c.v2", "c.v3", "c.shape").agg(F.count("*").alias("n"))
    return {(r[0], r[1], r[2], r[3], r[4]): r[5] for r in each.collect()}


def learn(found: DataFrame) -> dict[str, float]:
    counts = voting_patterns(found)
    return train_classifier(counts, estimate_reliabilities(counts))


def accepted(weights: dict[str, float], held: str = "candidates") -> tuple[Column, Column]:
    """Base spans, and base spans with the classifier's: arrays of (k, start, end, kind), k by the order of kinds."""

    def spans(keep) -> Column:
        order = F.array(*[F.lit(k) for k in ORDER])
        return F.array_sort(F.transform(F.filter(held, keep), lambda c: F.struct(F.array_position(order, c["kind"]).cast("int").alias("k"), c["start"].alias("start"), c["end"].alias("end"), c["kind"].alias("kind"))))

    base = spans(lambda c: c["base"])
    overlaps = lambda c: F.exists(held, lambda b: b["base"] & (b["start"] < c["end"]) & (c["start"] < b["end"]))
    added = spans(lambda c: ~c["base"] & (probability(weights, c) >= ACCEPT) & ~overlaps(c))
    return base, F.when(F.size(held) == 0, base).otherwise(F.array_sort(F.concat(base, added)))


def listed(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"], s["end"])), ",")


def detect_personal_data(docs: DataFrame) -> DataFrame:
    """doc_id, counts of base spans by kind, base_sha256, spans, and how many spans there are in all.

    Offsets are code points, ends exclusive.  Null and empty texts have no spans;
    repeated rows are found each; without any candidate nothing is learned and
    nothing is added.
    """
    found = materialise(find_candidates(docs.select("doc_id", "text")))
    base, spans = accepted(learn(found))
    out = found.select("doc_id", base.alias("base"), spans.alias("all"))
    count = lambda kind: F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return out.select("doc_id", *[count(k) for k in BASE], F.sha2(listed(F.col("base")), 256).alias("base_sha256"), listed(F.col("all")).alias("spans"), F.size("all").cast("long").alias("n_spans"))


def redact(docs: DataFrame) -> DataFrame:
    """``docs`` with each span replaced by its kind in angle brackets; overlapping spans become one.

    Rows are checkpointed with their candidates, so that patterns are tried once.
    """
    named = materialise(docs.withColumn("__candidates", candidates(F.coalesce("text", F.lit("")))))
    _, spans = accepted(learn(named.select(F.col("__candidates").alias("candidates"))), "__candidates")
    one = "struct<start:int,end:int,kind:string>"
    by_start = F.array_sort(F.transform(F.col("__spans"), lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), s["kind"].alias("kind"))))
    last = lambda a: F.element_at(a, -1)
    merged = F.aggregate(
        by_start,
        F.array().cast(f"array<{one}>"),
        lambda done, s: F.when((F.size(done) > 0) & (s["start"] < F.get(done, F.size(done) - 1)["end"]), F.concat(F.slice(done, 1, F.greatest(F.size(done) - 1, F.lit(0))), F.array(F.struct(last(done)["start"].alias("start"), F.greatest(last(done)["end"], s["end"]).alias("end"), last(done)["kind"].alias("kind"))))).otherwise(F.concat(done, F.array(s))),
    )
    cleaned = F.aggregate(
        "__merged",
        F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("out")),
        lambda done, s: F.struct(s["end"].alias("at"), F.concat(done["out"], F.array(F.concat(F.substring("text", done["at"] + 1, s["start"] - done["at"]), F.lit("<"), F.upper(s["kind"]), F.lit(">")))).alias("out")),
        lambda done: F.concat(F.array_join(done["out"], ""), F.substring("text", done["at"] + 1, F.length("text"))),
    )
    out = named.withColumn("__spans", spans).withColumn("__merged", merged)
    return out.withColumn("text", F.when(F.size("__merged") > 0, cleaned).otherwise(F.col("text"))).select(*[F.col(f"`{c}`") for c in docs.columns])
