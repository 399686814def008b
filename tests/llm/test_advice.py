"""Whole jobs: rows that earlier versions of the operators left out."""

import random

from gridslice.llm import html_blocks, license_scan, pii, shingles, simhash


def test_near_copies_at_the_asked_similarity(spark):
    """Brute force over five-word shingles, families denser than any pair of bits allows."""
    rnd = random.Random(4)
    base = [[f"w{rnd.randrange(400)}" for _ in range(n)] for n in (40, 90, 200, 300)]
    texts = ["", "two words", "TWO\twords"] + [" ".join(b) for b in base]
    for b in base:
        for _ in range(12):
            copy = list(b)
            for _ in range(rnd.randrange(1, 6)):
                copy[rnd.randrange(len(copy))] = f"new{rnd.randrange(9)}"
            texts.append(" ".join(copy))
    sets = [{tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if (w := t.lower().split()) else set() for t in texts]
    root = list(range(len(texts)))
    for _ in texts:
        for i, x in enumerate(sets):
            for j, y in enumerate(sets):
                if x == y or 5 * len(x & y) >= 4 * len(x | y) > 0:
                    root[i] = root[j] = min(root[i], root[j])
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    assert {r.doc_id: r.component_id for r in simhash.classes_of(df).collect()} == dict(enumerate(root))
    assert {r.doc_id for r in simhash.keep_first(df).collect()} == set(root)
    assert len(set(root)) < len({r.component_id for r in simhash.fingerprint_classes(df).collect()})
    hashed = [shingles.shingle_set(t, 5) for t in texts]
    assert all(shingles.most_shared(shingles.low_bytes(a), shingles.low_bytes(b)) >= len(set(a) & set(b)) for a in hashed for b in hashed)
    assert all(shingles.prefix_length(n, 80) == n - -(-4 * n // 5) + 1 for n in range(1, 99))


def test_loose_families_take_few_comparisons(spark, monkeypatch):
    """Copies that are near their source and not each other: pairs compared grow with the copies, not with their square."""
    rnd = random.Random(6)
    source = [f"w{rnd.randrange(5000)}" for _ in range(300)]
    texts = []
    for i in range(150):
        copy = list(source)
        for k in rnd.sample(range(0, 300, 5), 1 + i % 12):
            copy[k] = f"new{rnd.randrange(10**9)}"
        texts.append(" ".join(copy))
    sets = [set(shingles.shingle_set(t, 5).tolist()) for t in [*texts, " ".join(source)]]
    bits = [simhash.fingerprint_bytes(t.encode()) for t in [*texts, " ".join(source)]]
    root = list(range(len(sets)))
    for _ in range(4):
        for i, a in enumerate(sets):
            for j, b in enumerate(sets):
                if 5 * len(a & b) >= 4 * len(a | b) or (bits[i] ^ bits[j]).bit_count() <= 2:
                    root[i] = root[j] = min(root[i], root[j])
    assert sum(5 * len(a & b) >= 4 * len(a | b) for i, a in enumerate(sets) for b in sets[:i]) < 2500 < 11325  # of all pairs
    compared, plain = [], shingles.new_table

    def counted(some):
        path = plain(some)
        if some.columns == ["a", "b"]:
            compared.append(spark.read.parquet(path).count())
        return path

    monkeypatch.setattr(shingles, "new_table", counted)
    df = spark.createDataFrame([*enumerate(texts), (150, " ".join(source))], "doc_id long, text string").coalesce(1)
    found = {r.doc_id: r.component_id for r in simhash.classes_of(df).collect()}
    assert found == dict(enumerate(root))
    assert sum(compared) < 5 * len(texts)


def test_tables_of_ids_go_to_few_files(spark, monkeypatch):
    """As many as their rows ask for, whatever the number of shuffle partitions: each file of a local file system starts processes."""
    texts = [f"{' '.join(f'w{i}x{k}' for k in range(40))} end{j}" for i in range(60) for j in range(3)]
    files = []

    def tabled(some, plain=shingles.new_table):
        path = plain(some)
        if not {"body", "h"} & set(some.columns):
            files.append(len(spark.read.parquet(path).inputFiles()))
        return path

    def cut(some, *args, plain=shingles.cut_lineage):
        found = plain(some, *args)
        files.append(found.rdd.getNumPartitions())
        return found

    monkeypatch.setattr(shingles, "new_table", tabled)
    for module in (shingles, simhash):
        monkeypatch.setattr(module, "cut_lineage", cut)
    held = {"spark.sql.shuffle.partitions": "30", "spark.sql.adaptive.coalescePartitions.enabled": "false"}
    before = {key: spark.conf.get(key) for key in held}
    try:
        for key, value in held.items():
            spark.conf.set(key, value)
        df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").coalesce(2)
        found = {r.doc_id: r.component_id for r in simhash.classes_of(df).collect()}
    finally:
        for key, value in before.items():
            spark.conf.set(key, value)
    assert found == {i: i - i % 3 for i in range(180)}
    assert len(files) > 10 and set(files) == {1}


def test_shingles_run_without_values_of_other_operators():
    """A worker that has served the tokens stage gives its tokenizer back before texts are compared."""
    import sys

    import pyarrow as pa

    from gridslice.llm import common

    common.per_worker("bpe held", lambda: [bytes(100)] * 9)
    found = list(shingles._all_shingles(5).func(iter([pa.array(["two words", ""])])))
    assert [len(x) for x in found[0].to_pylist()] == [1, 0]
    assert not [k for k in sys.modules["_per_worker_values"].values if k.startswith("bpe")]


def test_fingerprints_decide_beside_shared_shingles(spark):
    """Texts of one fingerprint that share few distinct shingles, as most of them repeat."""
    same = "a phrase of some ten words that comes time and again " * 60
    texts = [(5, same + " ".join(f"x{i}" for i in range(9))), (7, same + " ".join(f"y{i}" for i in range(9))), (9, "other words altogether " * 20)]
    df = spark.createDataFrame(texts, "doc_id long, text string")
    assert shingles.most_shared(*[shingles.low_bytes(shingles.shingle_set(t, 5)) for _, t in texts[:2]]) < 20
    assert {r.doc_id: r.component_id for r in simhash.classes_of(df).collect()} == {5: 5, 7: 5, 9: 9}
    assert {r.doc_id for r in simhash.keep_first(df).collect()} == {5, 9}


def test_anchors_never_go_through_the_driver(spark):
    """A broadcast of all anchors, which the estimate of a small input allows, is larger than a driver's memory."""
    fps = spark.range(1000).selectExpr("xxhash64(id) as fp")
    plan = simhash.links(fps)._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan and "BroadcastHashJoin" not in plan


def test_acceptance_does_not_depend_on_the_size_of_the_corpus(spark):
    """Few seeds of one context among 600,000 other keyed values, which once raised the bar for it."""
    from pyspark.sql import functions as F

    few = [(-i, f"see api_secret={i:08x}{'a123456789bcdef0' * 2} end") for i in range(1, 51)]
    alone = spark.createDataFrame([*few, (0, None), (-99, "then api_secret=5f4dcc3b5aa765d61d8327deb882cf9 end")], "doc_id long, text string")
    many = spark.range(6_000).select((F.col("id") + 1).alias("doc_id"), F.array_join(F.transform(F.sequence(F.lit(1), F.lit(100)), lambda i: F.concat(F.lit("page: "), 123456 + i)), " ").alias("text"))
    assert pii.bootstrap(alone) == pii.bootstrap(alone.union(many)) == ["api_secret="]
    left = {r.doc_id: r.text for r in pii.redact(alone.union(many)).filter("doc_id < 1").collect()}
    assert left.pop(0) is None and set(left.values()) == {"see api_secret=[CONTEXT] end", "then api_secret=[CONTEXT] end"}


def test_long_licence_expressions():
    names = [f"Licence-{i}" for i in range(100)]
    found = license_scan.Scanner().scan(f"SPDX-License-Identifier: MIT AND {' AND '.join(names)}\nnext line")
    assert set(found[5]) == {"mit", *map(str.lower, names)} and found[6][0].endswith("Licence-99")


def test_main_text_is_whole():
    long = "word " * 60
    for odd in ("<datalist><option value=a><option value=b></datalist>", "<svg viewBox='0 0 1 1'/>", "<div><button>Press</div>", "<p><select><option>x</p>"):
        assert html_blocks.main_text(f"<body>{odd}<article><h1>Head</h1><p>{long}</p></article></body>") == f"Head\n{long.strip()}"
    for around in ("content-sidebar-wrap", "has-sidebar"):
        page = f"<body><div class='{around}'><article><header class='entry-header'><h1>Head</h1></header><p>{long}</p><div class='comments'><p>no</p></div></article></div></body>"
        assert html_blocks.main_text(page) == f"Head\n{long.strip()}"
    cards = f"<body><article><p>{long}</p></article><div class='comments'><article><p>first!</p></article></div></body>"
    assert html_blocks.main_text(cards) == long.strip()
    assert html_blocks.main_text("<article><p>a <button>go</button>b</p></article>") == "a b"
