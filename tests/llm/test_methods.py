"""What the learned operators compute, against plain versions of it, and awkward rows in them."""

import itertools
import math
import random

import numpy as np
from pyspark.sql import functions as F

from gridslice.llm import bpe, decontam, langid, license_scan, pii, quality_rff, reply_trees, simhash, weak_rules

CLASHING = "doc_id long, text string, Score double, FP long, matches string, token_ids string, decoded string, lang_pred string, stats string, n_words string, pii string, quality string"


def test_kernels_by_brute_force():
    texts = ["the cat sat", "le chat est là", "der Hund läuft", "", "12 !", "日本 x"]
    sets = [langid.gram_set(t) for t in texts[:3]]
    grams = np.unique(np.concatenate(sets))
    presence = np.zeros((len(grams), 3), dtype=np.float32)
    for j, s in enumerate(sets):
        presence[np.searchsorted(grams, s), j] = 1 / math.sqrt(len(s))
    found = langid.Scorer(langid.Model(["a"], grams, presence)).kernels(texts)
    for i, t in enumerate(texts):
        own = set(langid.gram_set(t).tolist()) & set(grams.tolist())
        for j, s in enumerate(sets):
            wanted = len(own & set(s.tolist())) / math.sqrt(max(1, len(own)) * len(s))
            assert abs(found[i, j] - wanted) < 1e-5
    letters = [chr(p) for p in (0x431, 0x3B1, 0x5D0, 0x645, 0x4E00, 0x3042)]
    assert len({tuple(langid.gram_set(c)) for c in letters}) == len(letters)


def test_calibration_by_brute_force():
    rnd = random.Random(4)
    for _ in range(60):
        rows = [(rnd.choice([0.1, 0.2, 0.3, 0.5, 0.8, 0.9]), rnd.randrange(2)) for _ in range(rnd.randrange(1, 25))]
        values = sorted({s for s, _ in rows})
        n = [sum(s == v for s, _ in rows) for v in values]
        y = [sum(label for s, label in rows if s == v) for v in values]
        mean = lambda i, j: sum(y[i : j + 1]) / sum(n[i : j + 1])  # noqa: B023, E731
        fitted = [max(min(mean(i, j) for j in range(k, len(values))) for i in range(k + 1)) for k in range(len(values))]
        blocks = [list(g) for _, g in itertools.groupby(range(len(values)), key=lambda k: round(fitted[k], 12))]  # noqa: B023
        steps = [sum(values[k] * n[k] for k in b) / sum(n[k] for k in b) for b in blocks]
        chances = list(itertools.accumulate([(sum(y[k] for k in b) + 0.5) / (sum(n[k] for k in b) + 1) for b in blocks], max))
        for _ in range(3):
            rnd.shuffle(rows)
            found = quality_rff.isotonic(np.array([s for s, _ in rows]), np.array([label for _, label in rows], dtype=float))
            assert np.allclose(found[0], steps) and np.allclose(found[1], chances)


def test_ridge_scores_by_brute_force(spark):
    rnd = np.random.default_rng(6)
    stats = rnd.normal(size=(300, len(quality_rff.NAMES))).astype(np.float32)
    labels = (stats[:, 0] + stats[:, 1] > 0).astype(int)
    rows = spark.createDataFrame([(i, [float(x) for x in s]) for i, s in enumerate(stats)], "doc_id long, stats array<float>").repartition(5)
    told = spark.createDataFrame([(i, int(y)) for i, y in enumerate(labels)], "doc_id long, quality int")
    settings = quality_rff.Settings(features=24)
    model = quality_rff.fit(rows, told, F.lit(True), settings=settings)
    apart = {r.doc_id for r in rows.filter(F.pmod(F.xxhash64(F.lit("calibrate"), "doc_id"), F.lit(4)) == 0).collect()}
    learn = [i for i in range(300) if i not in apart]
    assert np.allclose(model.mean, stats.mean(axis=0), atol=1e-5) and np.allclose(model.scale, stats.std(axis=0), atol=1e-5)
    x = model.expand(stats[learn].astype(np.float64))
    penalty = settings.ridge * len(learn) * np.eye(x.shape[1])
    penalty[-1, -1] = 1e-9
    assert np.allclose(model.weights, np.linalg.solve(x.T @ x + penalty, x.T @ labels[learn]), atol=1e-6)
    steps, chances = quality_rff.isotonic(model.raw(stats[sorted(apart)].astype(np.float64)), labels[sorted(apart)].astype(float))
    assert np.allclose(model.steps, steps, atol=1e-6) and np.allclose(model.chances, chances)


def test_posterior_by_brute_force(spark):
    rnd = random.Random(9)
    rows = [(i, *[rnd.choice([0, 1, 5, 60, 200, 900]) for _ in weak_rules.COUNTS]) for i in range(120)]
    df = spark.createDataFrame(rows, "doc_id long, " + ", ".join(f"{c} long" for c in weak_rules.COUNTS))
    rules = list(weak_rules.votes())
    cast = [tuple(r) for r in df.select(*[v.alias(n) for n, v in weak_rules.votes().items()]).collect()]
    bad = [sum(v == -1 for v in c) for c in cast]
    q = [0.97 if b == 0 else 0.4 if b == 1 else 0.05 for b in bad]
    for _ in range(4):
        n_good = sum(q)
        n_bad = len(q) - n_good
        prior, chance = min(0.97, max(0.3, n_good / len(q))), {}
        for k, rule in enumerate(rules):
            for v in (1, 0, -1):
                g = (sum(x for x, c in zip(q, cast) if c[k] == v) + 1) / (n_good + 3)
                b = (sum(1 - x for x, c in zip(q, cast) if c[k] == v) + 1) / (n_bad + 3)
                chance[rule, v] = ((g + b) / 2,) * 2 if v * (g - b) < 0 else (g, b)
        odds = [math.log(prior / (1 - prior)) + sum(math.log(chance[r, v][0] / chance[r, v][1]) for r, v in zip(rules, c)) for c in cast]
        q = [1 / (1 + math.exp(-o)) for o in odds]
    model = weak_rules.fit(df, rounds=4)
    assert abs(model.prior - prior) < 1e-9 and all(abs(model.chance[r][v][0] - g) < 1e-9 and abs(model.chance[r][v][1] - b) < 1e-9 for (r, v), (g, b) in chance.items())
    judged = {r.doc_id: r for r in weak_rules.judge(df, model).collect()}
    assert all(abs(judged[i].quality - q[i]) < 1e-9 and judged[i].kept == (not judged[i].base_failed and q[i] >= 0.5) for i in range(120))


def test_pattern_scores_by_brute_force(spark):
    rnd = random.Random(2)
    found = []
    for label in ("token", "page", "key", "id", "rare"):
        for _ in range(2 if label == "rare" else 12):
            digest = "".join(rnd.choice("0123456789abcdef") for _ in range(40)) + "a1"
            plain = "".join(rnd.choice("0123456789") for _ in range(8))
            short = "".join(rnd.choice("0123456789abcdef") for _ in range(29)) + "1a"
            found.append((f"{label}=", digest if rnd.random() < {"token": 0.9, "key": 0.5}.get(label, 0.1) else short if label != "page" else plain))
    df = spark.createDataFrame([(i, f"see {c}{v} end") for i, (c, v) in enumerate(found)], "doc_id long, text string")
    form = lambda v: ("digits" if v.isdigit() else "hex") + (":long" if len(v) >= 16 else f":{len(v)}")
    seed = lambda v: len(v) >= 32 and not v.isdigit()
    rows = [(c, form(v), seed(v)) for c, v in found if sum(c == d for d, _ in found) >= 3]
    forms = {f: sum(s for _, g, s in rows if g == f) / sum(g == f for _, g, _ in rows) for _, f, _ in rows}
    for _ in range(4):
        scores = {c: sum(1.0 if s else forms[f] for d, f, s in rows if d == c) / (sum(d == c for d, _, _ in rows) + 2) for c, _, _ in rows}
        forms = {f: sum(1.0 if s else scores[c] for c, g, s in rows if g == f) / sum(g == f for _, g, _ in rows) for _, f, _ in rows}
    for accept in (0.2, 0.5, 0.8):
        assert pii.bootstrap(df, settings=pii.Bootstrap(accept=accept)) == sorted(c for c, p in scores.items() if p >= accept)


def test_clashing_columns_repeats_and_one_id_on_two_texts(spark):
    row = (1, "a text of some words", 1.0, 2, "m", "t", "d", "l", "s", "n", "p", "q")
    df = spark.createDataFrame([row, row, (None, None, *row[2:]), (1, "a text before it", *row[2:])], CLASHING)
    bench = spark.createDataFrame([(1, " ".join(f"w{i}" for i in range(12)))], "item_id long, text string")
    from gridslice import _tokenizer_assets

    ranks = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
    for made in (
        langid.predict(df, None), pii.find(df, accepted=[]), pii.redact(df, accepted=[]), license_scan.scan(df), bpe.round_trip(df, ranks, _tokenizer_assets.PATTERN), decontam.contamination(df, bench),
        weak_rules.features(df), quality_rff.with_statistics(df), simhash.near_duplicates(df),
    ):
        names = [c.lower() for c in made.columns]
        assert made.count() == 4 and len(set(names)) == len(names)
    kept = simhash.keep_first(df).collect()
    assert sorted((r.doc_id is None, r.text or "") for r in kept) == [(False, "a text before it"), (True, "")]


def test_very_long_items_and_texts(spark):
    words = " ".join(f"w{i}" for i in range(60_000))
    df = spark.createDataFrame([(1, words), (2, "x"), (3, None)], "doc_id long, text string")
    bench = spark.createDataFrame([(7, words + " tail"), (8, None)], "item_id long, text string")
    found = {r.doc_id: r for r in decontam.contamination(df, bench).collect()}
    assert found[1].n_hit == 60_000 and [tuple(m) for m in found[1].matches] == [("7", 0, 0, 60_000)] and found[2].n_hit == found[3].n_hit == 0
    long = spark.createDataFrame([(1, "ein Wort und noch eins " * 40_000, "de"), (2, "ein Wort", "de"), (3, "a word and one more", "en"), (4, None, "en")], "doc_id long, text string, lang string")
    model = langid.fit(long, F.lit(True))
    assert {r.doc_id: r.lang_pred for r in langid.predict(long, model).collect()} == {1: "de", 2: "de", 3: "en", 4: "und"}


def test_turns_of_one_number_keep_an_order(spark):
    df = spark.createDataFrame([(1, t, "user", f"text {i:03}") for i in range(150) for t in (None,)] + [(1, 3, "assistant", "end")], "conv_id long, turn long, role string, text string").repartition(4)
    row = reply_trees.with_turns(reply_trees.format_conversations(df)).first()
    assert [t.text for t in row.turns] == [f"text {i:03}" for i in range(150)] + ["end"]


def test_stages_take_nulls_and_empty_tables(spark, tmp_path):
    import corpus_pipeline

    rows = [(1, "some words of a text in a language", "en", "s", 5), (2, None, None, None, None), (None, "12", "en", "s", 2), (3, "", "de", "s", 0)]
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    spark.createDataFrame([(1, None), (2, "words of a bench")], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    for docs in (spark.createDataFrame(rows, schema), spark.createDataFrame([], schema)):
        n = docs.count()
        for name, stage in corpus_pipeline.STAGES:
            made = stage(spark, docs, str(tmp_path))
            assert made.count() <= n
            assert name == "tokens" or made.columns == list(corpus_pipeline.COLUMNS)
