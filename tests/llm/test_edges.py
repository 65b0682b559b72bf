"""Decisions held against direct computations, and what every operator makes of odd tables."""

import json
from collections import Counter
from itertools import combinations

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from paretofold.llm import bestfit, chat, decontam, langid, lm_score, minhash_join, packing, pii, quality_clf, quality_rules, queries
from paretofold.llm.tokens import ChunkTokenizer

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
#: Columns that operators use inside, or return.
CLASHES = ("fp", "bands", "leader", "size", "u", "v", "m", "h", "__salt", "class_id", "kept", "score", "stats", "quality", "target", "piece", "nth", "task", "n_words", "prompt", "side", "n", "found", "spans", "lang_pred", "held_out")


def prose(n, seed, kinds=400):
    random = np.random.default_rng(seed)
    return " ".join(f"w{i}" for i in random.integers(0, kinds, n))


# ------------------------------------------------------------------ groups dealt over tasks


def test_rows_meet_their_group_through_salts(spark):
    rows = [("hot", i) for i in range(1000)] + [("cold", 5), (None, 7)]
    out = minhash_join.beside_group(spark.createDataFrame(rows, "g string, v long"), "g", "v", "least", F.min("v"), F.min)
    assert Counter(map(tuple, out.select("g", "v", "least").collect())) == Counter([*[("hot", i, 0) for i in range(1000)], ("cold", 5, 5)])


def test_components_of_stars_and_rings(spark):
    random = np.random.default_rng(5)
    edges = [(0, i) for i in range(1, 400)] + [(1000 + i, 1000 + (i + 1) % 30) for i in range(30)]
    edges += [tuple(map(int, 2000 + random.integers(0, 80, 2))) for _ in range(70)]
    parent = {x: x for e in edges for x in e}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        x, y = root(a), root(b)
        parent[max(x, y)] = min(x, y)
    out = {r["u"]: r["v"] for r in minhash_join.connected_components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert out == {x: root(x) for x in parent if root(x) != x}


def test_a_large_group_of_near_copies(spark):
    base = prose(200, 1)
    rows = [(i, f"{base} end{i}") for i in range(300)] + [(1000 + i, prose(60, 100 + i)) for i in range(20)]
    out = {r["doc_id"]: (r["class_id"], r["n_links"]) for r in minhash_join.jaccard_join(spark.createDataFrame(rows, "doc_id long, text string"), block=64).collect()}
    assert out == {**{i: (0, 299) for i in range(300)}, **{1000 + i: (1000 + i, 0) for i in range(20)}}


# ------------------------------------------------------------------ languages against direct decisions


LEXICONS = {"en": "the cat and dog were with this house that", "de": "der hund und die katze sind nicht das haus mit", "nl": "de hond en het huis zijn niet een kat met van", "fr": "le chien et la maison dans une rue avec les", "es": "el perro y la casa en una calle con los que"}


@pytest.fixture(scope="module")
def labelled(spark):
    random, rows = np.random.default_rng(0), []
    for k, (lang, text) in enumerate(LEXICONS.items()):
        rows += [(k * 1000 + i, " ".join(random.choice(text.split(), 9)), lang) for i in range(50)]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string").persist()


def test_families_then_one_against_one(spark, labelled):
    model = langid.train(labelled)
    margin = {}
    for r in labelled.collect():
        shares = langid.profile(r["text"]).astype(float)
        for k, column in enumerate(model.columns):
            f = shares @ model.table[:-1, k].astype(float) * model.scale + model.bias[k]
            margin[r["doc_id"], column] = 1 / (1 + np.exp(-np.clip(f * model.slope[k], -30, 30)))
    assert {c for c in model.columns if c[0] != "family"} == {("de", "en"), ("de", "nl"), ("en", "nl"), ("es", "fr")}
    for r in langid.identify(labelled, model).collect():
        p = {c: margin[r["doc_id"], c] for c in model.columns}
        family = max(("germanic", "romance"), key=lambda f: p["family", f])
        own = {"germanic": ["de", "en", "nl"], "romance": ["es", "fr"]}[family]
        wins, odds = Counter(), Counter()
        for a, b in combinations(own, 2):
            wins[a if p[a, b] >= 0.5 else b] += 1
            odds[a] += p[a, b]
            odds[b] += 1 - p[a, b]
        best = max(own, key=lambda x: (wins[x], odds[x]))
        want = p["family", family] / (p["family", "germanic"] + p["family", "romance"]) * odds[best] / (len(own) - 1)
        assert r["lang_pred"] == best and abs(r["score"] - want) < 1e-4


def test_machines_solve_their_problem():
    random = np.random.default_rng(2)
    x = random.normal(size=(60, 5))
    y = np.where(x[:, 0] + 0.7 * random.normal(size=60) > 0.4, 1.0, -1.0)
    m = langid.train_machine(x, y, cost=1.0, rounds=3000)
    c = len(y) / (2 * np.where(y > 0, (y > 0).sum(), (y < 0).sum()))

    def loss(w, bias):
        return 0.5 * w @ w + 0.5 * (bias / langid._BIAS) ** 2 + (c * np.maximum(0, 1 - y * (x @ w + bias)) ** 2).sum()

    least = loss(m.weights, m.bias)
    for _ in range(300):
        step = random.normal(size=6) * 10.0 ** random.uniform(-3, 0)
        assert loss(m.weights + step[:5], m.bias + step[5]) >= least - 1e-3


def test_equal_evidence_decides_alike(spark, labelled):
    docs = labelled.where("doc_id < 2000").select("doc_id", "text").withColumn("text", F.lit("the hund")).unionByName(labelled.select("doc_id", "text").limit(0))
    out = langid.identify(docs, langid.train(labelled)).collect()
    assert len({r["lang_pred"] for r in out}) == 1 and np.ptp([r["score"] for r in out]) < 1e-6


# ------------------------------------------------------------------ quality scores against a direct solution


def test_scores_equal_a_direct_solution(spark):
    random = np.random.default_rng(3)
    stats = random.normal(size=(600, len(quality_clf.STATISTICS)))
    quality = (stats[:, 0] + stats[:, 1] ** 2 + 0.5 * random.normal(size=600) > 0.8).astype(int)
    rows = spark.createDataFrame([(i, s.tolist(), int(q)) for i, (s, q) in enumerate(zip(stats, quality))], "doc_id long, stats array<double>, quality int").repartition(80)  # two rounds of merging
    scorer = quality_clf.fit(rows, features=24)
    calibrates = {r["doc_id"] for r in rows.where(F.pmod(F.xxhash64("doc_id", F.lit("calibration")), F.lit(5)) == 0).collect()}
    own = np.array([i not in calibrates for i in range(600)])
    fourier = quality_clf.Fourier.draw(stats.mean(axis=0), stats.std(axis=0), 24)
    z = fourier(stats)
    gram, right = quality_clf.normal_equations(rows, fourier)
    assert np.allclose(gram, z.T @ z) and np.allclose(right, z.T @ quality)
    penalty = quality_clf.RIDGE * own.sum() * np.eye(25)
    penalty[-1, -1] = 0
    weights = np.linalg.solve(z[own].T @ z[own] + penalty, z[own].T @ quality[own])
    assert np.allclose(scorer.weights, weights, rtol=1e-5, atol=1e-7)
    # the levels: for each calibration bin the greatest least mean over the runs of bins around it
    bins = np.floor((np.clip(z[~own] @ weights, -0.5, 1.5) + 0.5) * quality_clf.BINS / 2).astype(int)
    at = np.unique(bins)
    n, y = np.array([(bins == b).sum() for b in at]), np.array([quality[~own][bins == b].sum() for b in at])
    mean = lambda a, b: y[a : b + 1].sum() / n[a : b + 1].sum()
    level = [max(min(mean(a, b) for b in range(k, len(at))) for a in range(k + 1)) for k in range(len(at))]
    assert np.allclose(scorer.levels, sorted(set(np.round(level, 12))))
    got = np.array([r["score"] for r in quality_clf.score(rows, scorer).orderBy("doc_id").collect()])
    raw = z @ weights
    assert np.allclose(got, np.clip(0.999 * np.interp(raw, scorer.middles, scorer.levels) + 0.001 / (1 + np.exp(-8 * (raw - 0.5))), 0, 1), atol=1e-5)
    assert (np.diff(got[np.argsort(raw)]) >= -1e-9).all()


# ------------------------------------------------------------------ odd tables


def every_operator(spark, docs, bench, labels):
    """name -> rows of each operator over these tables."""
    turns = docs.select(F.col("doc_id").alias("pair_id"), F.lit(0).cast("long").alias("turn"), F.lit("user").alias("role"), "text", *[c for c in docs.columns if c not in ("doc_id", "text")])
    return {
        "join": minhash_join.jaccard_join(docs),
        "keep": minhash_join.keep_one(docs),
        "private": pii.detect_personal_data(docs),
        "redact": pii.redact(docs),
        "chat": chat.format_preferences(turns, turns),
        "leaks": decontam.contamination_report(decontam.find_contamination(docs, bench)),
        "cut": decontam.decontaminate(docs, bench),
        "rules": quality_rules.apply_rules(docs),
        "loss": lm_score.score_labelled(docs, labels),
        "pack": bestfit.pack_best_fit(docs),
        "language": langid.identify(docs, langid.train(langid.training_rows(docs))),
        "matrix": packing.matrix(packing.pack_binary(docs)),
        "quality": quality_clf.classify_quality(docs, labels),
    }


def test_columns_with_clashing_names_change_nothing(spark):
    rows = [(i, prose(50, i % 6) + (" the cat" if i % 2 else " le chien"), "en" if i % 2 else "fr", "s", 9) for i in range(24)]
    docs = spark.createDataFrame(rows, DOCS)
    bench = spark.createDataFrame([(1, prose(50, 3))], "item_id long, text string")
    labels = spark.createDataFrame([(i, i % 2) for i in range(24)], "doc_id long, quality int")
    more = lambda df: df.withColumns({c: F.lit("clash") for c in CLASHES if c not in df.columns})
    plain, odd = every_operator(spark, docs, bench, labels), every_operator(spark, more(docs), more(bench), more(labels))
    for name, rows in plain.items():
        skip = [] if name in ("rules", "language") else [c for c in rows.columns if c in ("sequence_id", "offset")]
        shown = [c for c in rows.columns if c in odd[name].columns and c not in skip]
        assert set(shown) == set(rows.columns) - set(skip), name
        if name == "matrix":
            assert rows.count() == odd[name].count()
            continue
        assert Counter(map(str, rows.select(*shown).collect())) == Counter(map(str, odd[name].select(*shown).collect())), name
    for name in ("keep", "redact", "cut"):
        assert all(set(r[c] for c in ("fp", "__salt", "found")) == {"clash"} for r in odd[name].collect()), name


def test_empty_tables_give_empty_results(spark, tmp_path):
    docs = spark.createDataFrame([], DOCS)
    bench = spark.createDataFrame([], "item_id long, text string")
    labels = spark.createDataFrame([], "doc_id long, quality int")
    for name, rows in every_operator(spark, docs, bench, labels).items():
        assert rows.count() == 0, name
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    bench.write.parquet(f"{tmp_path}/benchmark.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0


def test_very_long_texts_are_read_to_their_end(spark):
    long = prose(150_000, 1, 50_000) + " a.b@c.de the very last words of it"  # 1 MB, many pieces of every kind
    docs = spark.createDataFrame([(1, long, "en", "s", 1), (2, long + " x", "en", "s", 1), (3, "short", "en", "s", 1), (4, None, "en", "s", 1)], DOCS)
    bench = spark.createDataFrame([(7, "the very last words of it")], "item_id long, text string")
    labels = spark.createDataFrame([(i, i % 2) for i in range(1, 5)], "doc_id long, quality int")
    out = every_operator(spark, docs, bench, labels)
    assert {r["doc_id"]: (r["class_id"], r["n_links"]) for r in out["join"].collect()} == {1: (1, 1), 2: (1, 1), 3: (3, 0), 4: (4, 0)}
    assert {r["doc_id"]: r["n_email"] for r in out["private"].collect()} == {1: 1, 2: 1, 3: 0, 4: 0}
    n = len(long.split()) + 3  # a.b@c.de is four words
    assert {r["doc_id"]: (r["n_words"], r["n_hit"]) for r in out["leaks"].collect()} == {1: (n, 6), 2: (n + 1, 6), 3: (1, 0), 4: (0, 0)}
    assert {r["doc_id"]: r["n_words"] for r in out["rules"].collect()} == {1: n - 3, 2: n - 2, 3: 1, 4: 0}
    assert {r["doc_id"]: r["n_tokens"] for r in out["loss"].collect()}[2] == n + 3 + 1  # the marks . @ . and the x
    size = len(ChunkTokenizer().tokenizer.encode(long, add_special_tokens=False).ids) + 1
    assert {r["doc_id"]: r["n"] for r in out["pack"].groupBy("doc_id").agg(F.sum("length").alias("n")).collect()}[1] == size
    assert out["quality"].count() == out["language"].count() == 4
    rows = out["matrix"].select(F.length("ids").alias("a"), F.length("positions").alias("b")).distinct().collect()
    assert [tuple(r) for r in rows] == [(4 * packing.CAPACITY, 2 * packing.CAPACITY)]


def test_ties_and_repeated_rows_score_alike(spark):
    rows = [(i, "the same text again and again", "en", "s", 1) for i in range(30)] * 2
    docs = spark.createDataFrame(rows, DOCS)
    labels = spark.createDataFrame([(i, i % 2) for i in range(30)], "doc_id long, quality int")
    out = every_operator(spark, docs, spark.createDataFrame([], "item_id long, text string"), labels)
    assert {(r["class_id"], r["n_links"]) for r in out["join"].collect()} == {(0, 59)}
    for name in ("loss", "language", "quality"):
        found = [r["score"] for r in out[name].collect()]
        assert len(found) == 60 and np.ptp(found) < 1e-6, name


def test_contamination_sql_agrees_where_items_have_no_id(spark, tmp_path):
    folder = str(tmp_path)
    docs = spark.createDataFrame([(1, "before a secret passage after"), (2, "short item here"), (3, "clean"), (4, None)], "doc_id long, text string")
    docs.coalesce(1).write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame([(None, "a secret passage"), (None, "short item here"), (7, "short item here")], "item_id long, text string").coalesce(1).write.parquet(f"{folder}/benchmark.parquet")
    ran = duckdb.connect()
    for name in ("documents", "benchmark"):
        ran.execute(f"CREATE VIEW {name} AS SELECT * FROM read_parquet('{folder}/{name}.parquet/*.parquet')")
    want = sorted(ran.execute(queries.OP4_SQL).fetchall())
    columns = [d[0] for d in ran.description]
    got = queries.op4_decontaminate(spark, folder).select(*columns).collect()
    assert json.dumps(sorted(map(tuple, got))) == json.dumps(want) and [r[2] for r in want] == [3, 3, 0, 0]
