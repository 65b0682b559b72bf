import hashlib
import re
import zlib
from collections import Counter
from itertools import combinations

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from paretofold.llm import bestfit, chat, decontam, langid, lm_score, minhash_join, packing, pii, quality_clf, quality_rules
from paretofold.llm.tokens import ChunkTokenizer

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
FOLD = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def words(text):
    return WORD.findall((text or "").translate(FOLD))


def prose(n, seed, kinds=400):
    random = np.random.default_rng(seed)
    return " ".join(f"w{i}" for i in random.integers(0, kinds, n))


ODD = [None, "", " \n ", "!!! ###", "Ünïcode 😀 text", "a", "word " * 12, prose(3000, 9)]


@pytest.fixture(scope="module")
def docs(spark):
    base = [prose(120, i) for i in range(12)]
    near = [base[0].replace("w1", "x1", 2) for _ in range(2)] + [base[1] + f" tail{i}" for i in range(5)]
    texts = [*base, *near, base[2], base[2], base[2].upper(), *ODD]
    rows = [(i, t, "en" if i % 2 else "fr", f"s{i % 3}" if i % 5 else None, len(t or "")) for i, t in enumerate(texts)]
    return spark.createDataFrame([*rows, (None, base[3], None, None, None)], DOCS).persist()


def table(docs):
    return {r["doc_id"]: r["text"] for r in docs.where("doc_id is not null").collect()}


# ------------------------------------------------------------------ tokens and packing


@settings(max_examples=150, deadline=None)
@given(st.lists(st.text(alphabet=st.sampled_from("abzAÉßİσΣ'’!.,-_<|> \t\n\x1c\x85\xa0́　😀19ﬁ"), max_size=40), min_size=1, max_size=4))
def test_chunked_ids_equal_the_library(texts):
    tokenizer = test_chunked_ids_equal_the_library.__dict__.setdefault("t", ChunkTokenizer(most=20))
    for text, ids in zip(texts, tokenizer.batch(pa.array(texts)), strict=True):
        assert ids.tolist() == tokenizer.tokenizer.encode(text, add_special_tokens=False).ids


@settings(max_examples=80, deadline=None)
@given(st.dictionaries(st.integers(1, 40), st.integers(1, 9), min_size=1, max_size=12))
def test_plans_hold_every_piece_and_no_bin_overflows(counts):
    plan = bestfit.solve(counts, 40)
    used = Counter()
    for pattern, bins in plan.groups:
        assert sum(length * copies for length, copies in pattern) <= 40 and bins > 0
        for length, copies in pattern:
            used[length] += copies * bins
    assert used == Counter(counts)
    assert plan.bins >= bestfit.lower_bound(counts, 40)
    assert plan.bins == sum(bins for _, bins in plan.groups)


def fewest(lengths, capacity):
    """Least number of bins, by trying all ways."""
    best = len(lengths)

    def place(i, bins):
        nonlocal best
        if len(bins) >= best:
            return
        if i == len(lengths):
            best = len(bins)
            return
        for k in range(len(bins)):
            if bins[k] >= lengths[i] and bins[k] not in bins[:k]:
                place(i + 1, [*bins[:k], bins[k] - lengths[i], *bins[k + 1 :]])
        place(i + 1, [*bins, capacity - lengths[i]])

    place(0, [])
    return best


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(1, 20), min_size=1, max_size=8))
def test_dominance_reduction_never_costs_a_bin(lengths):
    lengths = sorted(lengths, reverse=True)
    counts = dict(Counter(lengths))
    fixed = bestfit.reduce_dominated(counts, 20)
    rest = sorted(Counter(counts).elements(), reverse=True)
    assert sum(n for _, n in fixed) + fewest(rest, 20) == fewest(lengths, 20)


def test_best_fit_on_histograms_equals_one_by_one():
    lengths = np.random.default_rng(3).integers(1, 60, 500).tolist()
    grouped = sum(n for _, n in bestfit.best_fit_decreasing(dict(Counter(lengths)), 100))
    assert grouped == len(packing.best_fit_bins(lengths, 100))


def test_packed_sequences_are_gapless_and_hold_the_ids(docs):
    rows = bestfit.pack_best_fit(docs, capacity=64).collect()
    tokenizer = ChunkTokenizer().tokenizer
    ids = {i: [*tokenizer.encode(t or "", add_special_tokens=False).ids, 0] for i, t in table(docs).items()}
    by = {}
    for r in rows:
        if r["doc_id"] is not None:
            own = ids[r["doc_id"]][r["start"] : r["start"] + r["length"]]
            assert len(own) == r["length"] and zlib.crc32(np.array(own, "<u4").tobytes()) == r["ids_crc32"]
            assert r["start"] == 64 * r["piece"]
        by.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for own in by.values():
        end = 0
        for offset, length in sorted(own):
            assert offset == end
            end += length
        assert end <= 64
    got = Counter(r["doc_id"] for r in rows)
    assert all(got[i] == -(-len(x) // 64) for i, x in ids.items())


def test_segment_tree_finds_the_tightest_bin():
    random, tree, held = np.random.default_rng(0), packing.CapacityTree(50), []
    for step in range(600):
        if random.random() < 0.5:
            space = int(random.integers(1, 51))
            tree.put(step, space)
            held.append(space)
        else:
            need = int(random.integers(1, 51))
            found = tree.take(need)
            best = min((x for x in held if x >= need), default=None)
            assert (found and found[1]) == best
            if best is not None:
                held.remove(best)


def test_binary_packing_round_trip(docs, tmp_path):
    packed = packing.pack_binary(docs, capacity=64, load_tokens=500)
    back = {}
    for r in packing.unpack(packed).collect():
        back.setdefault(r["doc_id"], {})[r["start"]] = np.frombuffer(r["ids"], "<u4").tolist()
    tokenizer = ChunkTokenizer().tokenizer
    for i, t in table(docs).items():
        assert sum((x for _, x in sorted(back[i].items())), []) == [*tokenizer.encode(t or "", add_special_tokens=False).ids, 0]
    for r in packed.collect():
        assert r["n_tokens"] <= 64 and r["cu_seqlens"][0] == 0 and r["cu_seqlens"][-1] == r["n_tokens"]
        want = np.concatenate([np.arange(b - a) for a, b in zip(r["cu_seqlens"], r["cu_seqlens"][1:])])
        assert np.frombuffer(r["positions"], "<u2").tolist() == want.tolist()
    packing.write_matrix(packed, str(tmp_path / "m"), 64)
    assert {len(r["ids"]) for r in docs.sparkSession.read.parquet(str(tmp_path / "m")).collect()} == {256}


# ------------------------------------------------------------------ near duplicates


def brute_links(texts, threshold=0.8):
    sets = {}
    for i, t in texts.items():
        w = words(t)
        sets[i] = frozenset(tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))) if w else frozenset()
    links, parent = Counter(), {i: i for i in sets}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in combinations(sorted(sets), 2):
        common = len(sets[a] & sets[b])
        same_text = not sets[a] and not sets[b] and texts[a] and texts[a] == texts[b]
        if same_text or common and common >= threshold * (len(sets[a]) + len(sets[b]) - common):
            links[a] += 1
            links[b] += 1
            x, y = root(a), root(b)
            parent[max(x, y)] = min(x, y)
    return links, {i: root(i) for i in sets}


@pytest.mark.parametrize("block", [2, 128])
def test_jaccard_join_equals_brute_force(docs, block):
    known = docs.where("doc_id is not null")
    links, classes = brute_links(table(docs))
    got = {r["doc_id"]: (r["class_id"], r["n_links"]) for r in minhash_join.jaccard_join(known, block=block).collect()}
    assert got == {i: (classes[i], links[i]) for i in classes}
    assert max(links.values()) >= 4


def test_keep_one_and_rows_without_ids(docs):
    kept = [r["doc_id"] for r in minhash_join.keep_one(docs).collect()]
    _, classes = brute_links(table(docs))
    assert sorted(i for i in kept if i is not None) == sorted(set(classes.values()))
    assert kept.count(None) == 1
    again = minhash_join.keep_one(docs.union(docs))
    assert Counter(r["doc_id"] for r in again.where("doc_id is not null").collect()) == Counter(set(classes.values()))
    assert minhash_join.jaccard_join(docs.limit(0)).isEmpty()


def test_bands_reach_their_recall():
    bands, rows = minhash_join.choose_bands(0.8, 0.999)
    assert 1 - (1 - 0.8**rows) ** bands >= 0.999 and bands * rows <= 128


def test_components_of_a_long_chain(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(100, 101)], "u long, v long")
    assert {(r[0], r[1]) for r in minhash_join.connected_components(edges).collect()} == {(i, 0) for i in range(1, 41)} | {(101, 100)}


# ------------------------------------------------------------------ contamination


ITEMS = [(1, " ".join(f"q{i}" for i in range(14))), (2, "short item here"), (3, None), (4, "..."), (10, " ".join(f"q{i}" for i in range(14))), (None, "w1 w2")]


def test_contamination_equals_brute_force(spark):
    texts = [prose(50, 1) + " " + " ".join(f"Q{i}," for i in range(2, 13)) + " " + prose(20, 2), "a short item here", "short item", "q0 " * 30, None, "", "x " + " ".join(f"q{i}" for i in range(9)), " ".join(["short item here"] * 3)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    bench = spark.createDataFrame(ITEMS, "item_id long, text string")
    for options in ({}, {"block_bytes": 20}, {"shard_words": 5}):
        rows = decontam.contamination_report(decontam.find_contamination(docs, bench, **options)).collect()
        for r in rows:
            w = words(texts[r["doc_id"]])
            hit, found = set(), set()
            for item, text in ITEMS:
                p = words(text)
                k = min(10, len(p))
                if item is None or not p:
                    continue
                for a in range(len(p) - k + 1):
                    for b in range(len(w) - k + 1):
                        if w[b : b + k] == p[a : a + k]:
                            hit |= set(range(b, b + k))
                            found.add(item)
            digest = hashlib.sha256(",".join(sorted(map(str, found))).encode()).hexdigest()
            assert (r["n_words"], r["n_hit"], r["n_items"], r["items_sha256"], r["contaminated"]) == (len(w), len(hit), len(found), digest, bool(hit))
    assert decontam.find_contamination(docs, bench.limit(0)).where("size(found.spans) > 0").isEmpty()


def test_decontaminate_cuts_passages_and_keeps_the_rest(spark):
    docs = spark.createDataFrame([(1, "Before, Short item here! After", "k"), (2, "short item here", "k"), (3, "clean text", None), (4, None, "k")], "doc_id long, text string, found string")
    bench = spark.createDataFrame(ITEMS[1:2], "item_id long, text string")
    cleaned = decontam.decontaminate(docs, bench)
    assert cleaned.columns == docs.columns and {r["found"] for r in cleaned.collect()} == {"k", None}
    out = {r["doc_id"]: r["text"] for r in cleaned.collect()}
    assert out == {1: "Before, ! After", 3: "clean text", 4: None}
    blocks = decontam.decontaminate(docs, spark.createDataFrame(ITEMS, "item_id long, text string"), block_bytes=20)
    assert {r["doc_id"]: r["text"] for r in blocks.collect()} == out


@settings(max_examples=40, deadline=None)
@given(st.lists(st.lists(st.integers(1, 3), min_size=1, max_size=12), min_size=1, max_size=5), st.lists(st.integers(1, 3), min_size=1, max_size=4))
def test_fm_index_finds_all_occurrences(runs, phrase):
    flat = np.array([x for r in runs for x in r])
    bounds = np.concatenate(([0], np.cumsum([len(r) for r in runs])))
    index = decontam.FMIndex(flat, bounds, 3)
    low, high = index.search(np.array([phrase + [0] * (4 - len(phrase))]), np.array([len(phrase)]))
    want = [int(bounds[k]) + i for k, r in enumerate(runs) for i in range(len(r) - len(phrase) + 1) if r[i : i + len(phrase)] == phrase]
    assert sorted(index.locate(np.arange(low[0], high[0])).tolist()) == sorted(want)


# ------------------------------------------------------------------ personal data


PATTERNS = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def luhn(digits):
    total = 0
    for i, c in enumerate(reversed(digits)):
        v = int(c) * (1 + i % 2)
        total += v - 9 if v > 9 else v
    return total % 10 == 0


def base_spans(text):
    for kind, pattern in PATTERNS.items():
        for m in re.finditer(pattern, text or ""):
            digits = re.sub("[^0-9]", "", m[0])
            if kind == "ip" and any(int(p) > 255 for p in m[0].split(".")):
                continue
            if kind == "card" and not (13 <= len(digits) <= 19 and luhn(digits)) or kind == "phone" and not 9 <= len(digits) <= 15:
                continue
            yield f"{kind}:{m.start()}:{m.end()}"


PRIVATE = [
    "a@b.c.@d.e x@y", "1.2.3.4.5.6.7.8 and 999.1.1.1 0001.2.3.4", "+1 (2) 3 4567 89- ++49 123 456 789", "4111 1111 1111 1111 2 4111-1111-1111-1111", "12345678901234567890123", "😀 mail a.b@c.de 4111111111111111",
    "1 " * 2000 + "9", "7" * 50_000, "a@" * 5000, "1.1.1.1 " * 600, None, "", 'token = "4d44c79e8bf7c5" call (212) 555-1234',
]


def test_base_spans_equal_the_patterns(spark):
    docs = spark.createDataFrame(list(enumerate(PRIVATE)), "doc_id long, text string")
    for r in pii.detect_personal_data(docs).collect():
        want = list(base_spans(PRIVATE[r["doc_id"]]))
        assert r["base_sha256"] == hashlib.sha256(",".join(want).encode()).hexdigest()
        assert [r[f"n_{k}"] for k in PATTERNS] == [sum(w.startswith(k) for w in want) for k in PATTERNS]
        assert set(want) <= set(r["spans"].split(",")) | {""}
    assert pii.detect_personal_data(docs.limit(0)).isEmpty()


def test_redaction(spark):
    docs = spark.createDataFrame([(1, "😀 write a.b@c.de or +49 123 456 789!", 1), (2, "nothing", 2), (3, None, 3)], "doc_id long, text string, candidates int")
    out = pii.redact(docs)
    assert out.columns == docs.columns
    assert all(r["doc_id"] == r["candidates"] for r in out.collect())
    assert {r[0]: r[1] for r in out.collect()} == {1: "😀 write <EMAIL> or <PHONE>!", 2: "nothing", 3: None}


def test_em_learns_which_labelers_to_trust():
    random = np.random.default_rng(0)
    counts = Counter()
    for _ in range(4000):
        truth = random.random() < 0.4
        votes = [int((truth if random.random() < right else not truth) * 2 - 1) for right in (0.95, 0.8, 0.6)]
        counts["card", *votes, 2] += 1
    model = pii.estimate_reliabilities(counts)
    right = [m[1, 1] for m in model.votes]
    assert right[0] > right[1] > right[2] and abs(right[0] - 0.95) < 0.06
    weights = pii.train_classifier(counts, model)
    assert weights["v1=1"] > weights["v3=1"]


# ------------------------------------------------------------------ quality rules, scores, languages


def test_rules_equal_brute_force(docs):
    out = {r["doc_id"]: r for r in quality_rules.apply_rules(docs).collect()}
    for i, text in table(docs).items():
        w = re.findall(r"[^\x20\x09-\x0D]+", text or "")
        runs = Counter(tuple(w[k : k + 5]) for k in range(len(w) - 4))
        inside = {p for k in range(len(w) - 4) if runs[tuple(w[k : k + 5])] > 1 for p in range(k, k + 5)}
        lines = [x for x in (text or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
        r = out[i]
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) == (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text or "")), len(lines) - len(set(lines)), len(inside))
        assert r["base_failed"] == (len(w) < 10 or 100 * len(inside) > 20 * len(w)) and not (r["base_failed"] and r["kept"])
    assert len(out) == docs.count()
    assert quality_rules.apply_rules(docs.limit(0)).isEmpty()


def test_sketches_merge_and_bound_quantiles(spark):
    values = np.random.default_rng(1).lognormal(5, 1, 3000).astype(int)
    zeros = {c: F.lit(0).cast("long") for c in quality_rules.COUNTS}
    rows = spark.createDataFrame([(int(v), i % 2) for i, v in enumerate(values)], "v long, side int").withColumns({**zeros, "n_words": F.lit(1000).cast("long"), "n_repeat_words": F.col("v"), "g": F.lit("x")})
    both = quality_rules.sketch(rows, ["g"])
    parts = quality_rules.merge_sketches(*[quality_rules.sketch(rows.where(F.col("side") == s), ["g"]) for s in (0, 1)])
    assert sorted(map(tuple, both.collect())) == sorted(map(tuple, parts.collect()))
    high = quality_rules.fences(both, ["g"]).first()["__fence_repeat_rate"]["high"]
    q1, q3 = np.quantile(values, [0.25, 0.75], method="inverted_cdf")
    assert abs(high - (q3 + 3 * (q3 - q1))) <= 0.15 * high


def test_target_like_text_scores_lower(spark):
    rows = [(i, prose(60, i), True) for i in range(20)] + [(100 + i, "".join(chr(97 + (7 * k + i) % 26) for k in range(300)), False) for i in range(20)] + [(200, None, None), (201, "", False)]
    corpus = spark.createDataFrame(rows, "doc_id long, text string, target boolean")
    out = {r["doc_id"]: r for r in lm_score.score_documents(corpus, corpus).collect()}
    assert max(out[i]["score"] for i in range(20)) < min(out[100 + i]["score"] for i in range(20))
    assert out[200]["score"] == out[201]["score"] == 0 and len(out) == len(rows)
    assert lm_score.score_documents(corpus.limit(0), corpus.limit(0)).isEmpty()


def test_model_probabilities_sum_to_one():
    size = 5
    counts = np.random.default_rng(0).integers(0, 3, size**3).astype(float)
    assert np.allclose((2.0 ** -lm_score.losses(counts, size).reshape(-1, size).astype(float)).sum(axis=1), 1, atol=1e-5)


def test_ngram_counts_are_exact(spark):
    texts = ["abcab", None, "", "ab" * 50]
    docs = spark.createDataFrame([(t, i == 0) for i, t in enumerate(texts)], "text string, target boolean")
    vocabulary = lm_score.Vocabulary.most_frequent(lm_score.character_counts(docs), 4)
    n, want = vocabulary.size, Counter()
    for t in texts:
        codes = vocabulary.codes[[ord(c) for c in "\n\n" + (t or "")]].tolist()
        want.update((a * n + b) * n + c for a, b, c in zip(codes, codes[1:], codes[2:]))
    assert {r["cell"]: r["background"] for r in lm_score.ngram_counts(docs, vocabulary).collect()} == want


SAMPLES = {"en": "the cat and the dog were with this house that", "de": "der hund und die katze sind nicht das haus mit", "fr": "le chien et la maison dans une rue avec les", "es": "el perro y la casa en una calle con los que"}


def test_languages_of_held_out_rows(spark):
    random, rows = np.random.default_rng(0), []
    for k, (lang, text) in enumerate(SAMPLES.items()):
        for i in range(60):
            rows.append((k * 1000 + i, " ".join(random.permutation(text.split())), lang))
    docs = spark.createDataFrame([*rows, (9001, None, "en"), (9002, "123 !!", "en"), (9003, "", None)], "doc_id long, text string, lang string")
    model = langid.train(langid.training_rows(docs))
    assert [langid.family_of(x) for x in ("en", "fr-CA", "xx")] == ["germanic", "romance", "only-xx"]
    out = {r["doc_id"]: r for r in langid.identify(docs, model).collect()}
    assert np.mean([out[i]["lang_pred"] == lang for i, _, lang in rows]) > 0.99
    assert all(out[i]["lang_pred"] == "und" and out[i]["score"] == 0 for i in (9001, 9002, 9003))
    assert all(0 <= r["score"] <= 1 for r in out.values())
    assert langid.train(docs.limit(0)) is None and langid.identify(docs, None).where("lang_pred <> 'und'").isEmpty()


def test_long_texts_score_alike_in_pieces(spark, monkeypatch):
    docs = spark.createDataFrame([(i, t, k) for i, (k, t) in enumerate(SAMPLES.items())], "doc_id long, text string, lang string")
    model = langid.train(docs)
    texts = [" ".join([SAMPLES["de"]] * 40), "x", SAMPLES["fr"], "", SAMPLES["en"]]
    whole = model.score(texts)
    monkeypatch.setattr(langid, "PIECE", 64)
    for (a, p), (b, q) in zip(whole, model.score(texts), strict=True):
        assert a == b and abs(p - q) < 1e-6


def test_quality_of_held_out_rows(spark):
    random = np.random.default_rng(0)
    rows = [(i, prose(80, i) if i % 2 else " ".join(random.choice(["#", "x###", "A"], 80)), i % 2) for i in range(400)]
    docs = spark.createDataFrame([*[r[:2] for r in rows], (900, None), (901, "")], "doc_id long, text string")
    labels = spark.createDataFrame([*[(r[0], r[2], 0) for r in rows], (5, None, None), (None, 1, 0), (7, 1, 0)], "doc_id long, quality int, toxic int")
    out = {r["doc_id"]: r for r in quality_clf.classify_quality(docs, labels, features=32).collect()}
    assert len(out) == 402 and all(0 <= r["score"] <= 1 for r in out.values())
    held = [i for i, _, _ in rows if zlib.crc32(str(i).encode()) % 3 == 1]
    assert all(out[i]["held_out"] for i in held) and sum(r["held_out"] for i, r in out.items() if i < 900) == len(held)
    assert np.mean([out[i]["predicted"] == i % 2 for i in held]) > 0.97
    assert {r["score"] for r in quality_clf.classify_quality(docs, labels.limit(0), features=32).collect()} == {0.5}


def test_isotonic_levels_never_fall():
    random = np.random.default_rng(0)
    x = np.arange(50.0)
    middles, levels = quality_clf.isotonic(x, x / 50 + random.normal(0, 0.2, 50), random.integers(1, 9, 50))
    assert (np.diff(levels) > 0).all() and (np.diff(middles) > 0).all()


# ------------------------------------------------------------------ chat


def test_preference_pairs(spark):
    kind = "pair_id long, turn long, role string, text string"
    chosen = spark.createDataFrame([(1, 0, "user", "hi"), (1, 1, "assistant", "yes"), (1, 1, "assistant", "yes"), (2, 0, None, None), (3, 0, "user", "only"), (None, 0, "user", "lost")], kind)
    rejected = spark.createDataFrame([(1, 0, "user", "hi"), (1, 1, "assistant", "no"), (1, 2, "user", "why"), (2, 0, "user", ""), (4, 0, "user", "other")], kind)
    out = {r["pair_id"]: r for r in chat.format_preferences(chosen, rejected).collect()}
    assert set(out) == {1, 2, 3, 4}
    one = out[1]
    assert one["prompt"] == "<|user|>\nhi<|end|>\n" and one["chosen"] == "<|assistant|>\nyes<|end|>\n"
    a, b = map(int, one["chosen_mask"].split(":"))
    assert one["chosen"][a:b] == "yes<|end|>" and one["rejected_mask"].count(":") == 1
    assert out[2]["n_prompt_turns"] == 1 and out[2]["chosen"] == out[2]["rejected"] == ""
    assert out[3]["rejected"] == "" and out[4]["chosen"] == "" and out[3]["n_prompt_turns"] == 0
    assert chat.format_preferences(chosen.limit(0), rejected.limit(0)).isEmpty()


CYRILLIC = [chr(c) for c in range(0x0430, 0x0450)]


def test_a_second_script_is_told_apart(spark):
    """Documents of rare scripts in a mostly Latin corpus score by their words."""
    random = np.random.default_rng(4)
    latin = "".join(chr(c) for c in range(33, 127))  # the 94 most frequent code points
    lexicon = ["".join(random.choice(CYRILLIC, 5)) for _ in range(60)]
    text = lambda words: " ".join(random.choice(words, 40))
    rows = [(i, " ".join(random.permutation(list(latin * 20))), False) for i in range(10)]
    rows += [(100 + i, text(lexicon[:30]), True) for i in range(10)] + [(200 + i, text(lexicon[30:]), False) for i in range(10)]
    rows += [(300 + i, "".join(random.choice(list("天地玄黄宇宙洪荒"), 30)), True) for i in range(5)] + [(400 + i, "".join(random.choice(list("日月盈昃辰宿列张"), 30)), False) for i in range(5)]
    corpus = spark.createDataFrame(rows, "doc_id long, text string, target boolean")
    out = {r["doc_id"]: r["score"] for r in lm_score.score_documents(corpus, corpus).collect()}
    assert max(out[100 + i] for i in range(10)) < min(out[200 + i] for i in range(10)) - 1
    assert max(out[300 + i] for i in range(5)) < min(out[400 + i] for i in range(5)) - 1


def test_word_models_equal_brute_force_in_blocks_and_pieces(spark, monkeypatch):
    texts = [prose(30, i, 20) for i in range(12)] + ["a " + "b" * 700 + " c", None, "", "!?", prose(300, 5, 20)]
    docs = spark.createDataFrame([(i if i else None, t) for i, t in enumerate(texts)], "doc_id long, text string")
    labels = spark.createDataFrame([(3, 1), (3, 1), (4, 0), (12, 1), (99, 1), (None, 1)], "doc_id long, quality int")
    monkeypatch.setattr(lm_score, "PIECE", 64)
    split = [["^", "^", *re.findall(r"\w+|[^\w\s]", t or "")] for t in texts]
    vocabulary = len({w for s in split for w in s[2:]})
    counts = [Counter(), Counter()]
    for i, s in enumerate(split):
        for model in (0, 1)[: 2 if i in (3, 12) else 1]:
            counts[model].update([g for k in range(2, len(s)) for g in ((s[k],), (s[k - 1], s[k]), tuple(s[k - 2 : k + 1]))])
            counts[model].update([("^",), ("^", "^")] if len(s) > 2 else [])
            counts[model]["all"] += len(s) - 2
    out = {r["doc_id"]: r for r in lm_score.score_labelled(docs, labels, block_size=200).collect()}
    assert len(out) == len(texts)
    for i, s in enumerate(split):
        want = [0.0, 0.0]
        for m, c in enumerate(counts):
            for k in range(2, len(s)):
                p = (c[(s[k],)] + 1) / (c["all"] + vocabulary + 1)
                for n in (1, 2):
                    p = (c[tuple(s[k - n : k + 1])] + lm_score.LEAN * p) / (c[tuple(s[k - n : k])] + lm_score.LEAN)
                want[m] -= np.log2(p) / (len(s) - 2)
        got = out[i if i else None]
        assert got["n_tokens"] == len(s) - 2
        assert np.allclose([got["background_loss"], got["target_loss"], got["score"]], [*want, want[1] - want[0]])


def test_keep_one_where_an_id_repeats_with_other_texts(spark):
    near = prose(120, 71)
    rows = [(1, near), (2, prose(120, 72)), (2, prose(120, 73)), (3, near + " tail"), (3, prose(120, 74)), (3, prose(120, 74)), (4, prose(120, 75)), (5, ""), (5, prose(120, 76)), (None, near), (None, prose(120, 77))]
    out = minhash_join.keep_one(spark.createDataFrame(rows, "doc_id long, text string"))
    kept = Counter((r["doc_id"], r["text"]) for r in out.collect())
    assert kept == Counter(set(rows) - {(3, near + " tail")})


def test_items_without_an_id_hit_words(spark):
    docs = spark.createDataFrame([(1, "before a secret passage after"), (2, "short item here"), (3, "clean")], "doc_id long, text string")
    bench = spark.createDataFrame([(None, "a secret passage"), (None, "short item here"), (7, "short item here")], "item_id long, text string")
    for options in ({}, {"block_bytes": 10}):
        out = {r["doc_id"]: (r["n_hit"], r["n_items"], r["contaminated"]) for r in decontam.contamination_report(decontam.find_contamination(docs, bench, **options)).collect()}
        assert out == {1: (3, 0, True), 2: (3, 1, True), 3: (0, 0, False)}
        assert {r["doc_id"]: r["text"].split() for r in decontam.decontaminate(docs, bench, **options).collect()} == {1: ["before", "after"], 3: ["clean"]}


def test_long_and_unquoted_secrets_are_candidates(spark):
    long = "eyJ0" + "aB3x" * 200
    texts = [f'token = "{long}" end', "password: hunter22x end", "token: abc", 'api_key="abcd1234efgh"', "no secret here"]
    rows = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").select("doc_id", F.filter(pii.candidates(F.col("text")), lambda c: c["kind"] == "secret").alias("c")).collect()
    found = {r["doc_id"]: [(texts[r["doc_id"]][c["start"] : c["end"]], c["v1"]) for c in r["c"]] for r in rows}
    assert found == {0: [(f'token = "{long}"', 1)], 1: [("password: hunter22x", 1)], 2: [], 3: [('api_key="abcd1234efgh"', 1)], 4: []}


def test_places_of_keys_that_agree_in_what_is_sorted_first(monkeypatch):
    keys = np.random.default_rng(3).integers(0, 1 << 10, 5000).astype(np.uint64) | np.uint64(1 << 51)
    for bits in (lm_score.KEY_BITS, 60):  # with 60 the low byte and more is only told apart afterwards
        monkeypatch.setattr(lm_score, "KEY_BITS", bits)
        found, at = lm_score._ranked(keys)
        want, places = np.unique(keys, return_inverse=True)
        assert (found == want).all() and (at == places).all()
    assert [len(x) for x in lm_score._ranked(keys[:0])] == [0, 0]


def test_item_ids_of_any_type(spark):
    docs = spark.createDataFrame([(1, "a b c"), (2, "x y")], "doc_id long, text string")
    items = spark.createDataFrame([("q-2", "a b c"), ("q-10", "b c"), (None, "x")], "item_id string, text string")
    found = {r["doc_id"]: (r["found"]["items"], [tuple(s) for s in r["found"]["spans"]]) for r in decontam.find_contamination(docs, items).collect()}
    assert found == {1: (["q-10", "q-2"], [(0, 3)]), 2: ([], [(0, 1)])}
