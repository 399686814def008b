"""Brute-force checks of the text operators on small tables with awkward rows."""

import collections
import hashlib
import random
import re

import pytest
import xxhash
from pyspark.sql import functions as F

from gridslice import _tokenizer_assets
from gridslice.llm import bpe, decontam, html_blocks, langid, license_scan, pii, quality_rff, reply_trees, simhash, weak_rules

RANKS = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
LONG = " ".join(f"word{i % 997} and mail{i}@host.example 10.0.{i % 300}.7" for i in range(2_000))
TEXTS = [
    None, "", " \n\t ", "one", "a b c a b c\n\x0b \nx\nx\n", "Released under the MIT License. mit-license MIT LICENSE", "é+49 (30) 123-45 67é a@b.c_d@e.f 1.2.3.4.5.6.7.8 0001.2.3.4 4111 1111 1111 1111",
    "Ünïcödé 日本語 текст 😀   \x85 it's we'll  two  spaces", "the end of the line is here and it goes on for a while so that there are ten words", "a" * 5000, LONG, "dup dup dup dup", "dup dup dup dup",
]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i if i != 3 else None, t, "en" if i % 2 else None, 1.5) for i, t in enumerate(TEXTS)]
    return spark.createDataFrame([*rows, rows[4]], "doc_id long, text string, lang string, score double").repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], "doc_id long, text string, lang string, score double")


def by_text(df, *cols):
    return {r["text"]: tuple(r[c] for c in cols) for r in df.select("text", *cols).collect()}


def lower(t):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or "")


def words(t):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lower(t))


def test_fingerprints_and_components(docs, empty):
    def fp(t):
        w = re.findall(rb"[^\x20\x09-\x0D]+", lower(t).encode())
        shingles = [b" ".join(w[i : i + 3]) for i in range(len(w) - 2)] or ([b" ".join(w)] if w else [])
        hashes = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
        return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))

    rows = docs.collect()
    found = simhash.near_duplicates(docs).select("doc_id", "text", "fingerprint", "component_id", "score").collect()
    assert len(found) == len(rows) and all(r.fingerprint == f"{fp(r.text):016x}" for r in found)
    prints = [(r.doc_id, fp(r.text)) for r in rows]
    for r in found:
        reach, frontier = {fp(r.text)}, {fp(r.text)}
        while frontier:
            frontier = {f for _, f in prints if f not in reach and any((f ^ g).bit_count() <= 2 for g in frontier)}
            reach |= frontier
        assert r.component_id == min((d for d, f in prints if f in reach and d is not None), default=None)
    kept = simhash.keep_first(docs)
    assert kept.columns == docs.columns
    ids = [r.doc_id for r in kept.collect()]
    assert ids.count(11) == 1 and 12 not in ids and ids.count(4) == 1
    assert simhash.near_duplicates(empty).count() == 0 and simhash.keep_first(empty).count() == 0


def test_links_of_dense_families(spark):
    """Words around one centre: anchors above the limit go through one-bit neighbourhoods."""
    rnd = random.Random(3)
    centre = rnd.getrandbits(64)
    words_ = {centre} | {centre ^ (1 << rnd.randrange(64)) ^ (1 << rnd.randrange(64)) for _ in range(150)} | {rnd.getrandbits(64) for _ in range(50)}
    signed = [w - (1 << 64) if w >> 63 else w for w in words_]
    fps = spark.createDataFrame([(w,) for w in signed], "fp long")
    for limit in (4, 256):
        roots = {r.node: r.root for r in simhash.components(simhash.links(fps, small_anchor=limit)).collect()}
        for a in signed:
            for b in signed:
                if ((a ^ b) & (1 << 64) - 1).bit_count() <= 2:
                    assert roots.get(a, a) == roots.get(b, b)
        assert len({roots.get(a, a) for a in signed}) == 51


def test_contamination(spark, docs, empty):
    items = [(1, "the end of the line is here and it goes on for a while"), (2, "ONE"), (3, None), (4, "   "), (5, "text 日本語"), (5, "dup dup dup")]
    bench = spark.createDataFrame(items, "item_id long, text string")
    wins = collections.defaultdict(set)
    for k, t in items:
        w = words(t)
        for win in [tuple(w)] if 0 < len(w) < 10 else [tuple(w[i : i + 10]) for i in range(len(w) - 9)]:
            wins[win].add(str(k))
    for block in (1 << 20, 8):
        found = decontam.contamination(docs, bench, block_bytes=block)
        assert "score" in found.columns
        for t, got in by_text(found, "n_words", "n_hit", "matches").items():
            w, hit, who = words(t), set(), set()
            for win, k in wins.items():
                for i in range(len(w) - len(win) + 1):
                    if tuple(w[i : i + len(win)]) == win:
                        hit |= set(range(i, i + len(win)))
                        who |= k
            assert (*got[:2], [m.item_id for m in got[2]]) == (len(w), len(hit), sorted(who)), t
            for m in got[2]:
                mine = [words(x) for k, x in items if str(k) == m.item_id]
                same = lambda v, o, i: next((n for n in range(min(len(v) - o, len(w) - i)) if v[o + n] != w[i + n]), min(len(v) - o, len(w) - i))  # noqa: B023, E731
                fits = [(-same(v, o, i), i, o) for v in mine for o in range(len(v)) for i in range(len(w)) if v[o] == w[i]]
                assert (-m.n_words, m.doc_word, m.item_word) == min(x for x in fits if -x[0] >= min(10, min(map(len, mine)))), t
    clean = decontam.drop_contaminated(docs, bench)
    assert clean.columns == docs.columns and "one" not in [r.text for r in clean.collect()]
    assert decontam.contamination(docs, bench.limit(0)).filter("n_hit > 0").isEmpty()
    assert decontam.contamination(empty, bench).count() == 0
    long = decontam.contamination(docs, bench).filter("n_hit > 0").collect()
    assert any(m.n_words == 14 for r in long for m in r.matches)


def test_matches_of_repeating_texts():
    """Many places times many equal windows, and one very long item, in bounded pieces."""
    block = decontam.QueryBlock([("a", "x " * 400), ("b", "y x x z " * 30), ("c", " ".join(f"w{i}" for i in range(30_000)))])
    texts = ["x " * 5000, "y x x z " * 40, " ".join(f"w{i}" for i in range(29_000)) + " end"]
    shard = decontam.Shard([[block.vocabulary.get(w, 0) for w in decontam.words_of(t)] for t in texts], block)
    assert sorted(shard.longest()) == [(0, 0, 400, 0, 0), (1, 1, 120, 0, 0), (2, 2, 29_000, 0, 0)]


def test_bpe_is_tiktoken(docs, empty):
    import tiktoken

    own = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=bpe.read_ranks(RANKS), special_tokens={})
    encoded = bpe.encode(docs, RANKS, _tokenizer_assets.PATTERN)
    for t, (ids,) in by_text(encoded, "token_ids").items():
        assert ids == own.encode_ordinary(t or "")
    for t, (back,) in by_text(bpe.decode(encoded, RANKS), "decoded").items():
        assert back == (t or "")
    for t, (ids, back) in by_text(bpe.round_trip(docs, RANKS, _tokenizer_assets.PATTERN), "token_ids", "decoded").items():
        assert ids == own.encode_ordinary(t or "") and back == (t or "")
    assert bpe.round_trip(empty, RANKS, _tokenizer_assets.PATTERN).count() == 0
    machine = bpe.Transducer(own._mergeable_ranks)
    rnd = random.Random(5)
    for _ in range(3000):
        piece = bytes(rnd.choice(b"abcdeothn \xc3\xa9\xe4\xb8\xad!1") for _ in range(rnd.randint(1, 30)))
        assert machine.encode_piece(piece) == own.encode_single_piece(piece) if hasattr(own, "encode_single_piece") else own._encode_single_piece(piece)


def test_utf8_machine():
    rnd = random.Random(2)
    for raw in ("aé中😀z".encode() * 3, b"\xff\xc3a\xe4\xb8", b"\xed\xa0\x80x", b"\xf0\x9f\x98"):
        for _ in range(20):
            machine, out, at = bpe.Utf8Machine(), "", 0
            while at < len(raw):
                step = rnd.randint(1, 4)
                out += machine.feed(raw[at : at + step])
                at += step
            assert out + machine.finish() == raw.decode("utf-8", "replace")


def test_licences(docs, empty):
    for t, got in by_text(license_scan.scan(docs), "n_words", "n_base", "first_word", "last_word", "base_label_list").items():
        w, starts, labels = words(t), [], set()
        for phrase, label in license_scan.BASE_PHRASES.items():
            p = phrase.split()
            hits = [i for i in range(len(w) - len(p) + 1) if w[i : i + len(p)] == p]
            starts += hits
            labels |= {label} if hits else set()
        assert got == (len(w), len(starts), min(starts, default=None), max(starts, default=None), sorted(labels))
    assert license_scan.scan(empty).count() == 0
    read = lambda e: license_scan.evaluate(license_scan.to_postfix(e))
    assert read("MIT OR GPL-3.0-only") == ({"mit", "gpl-3.0-only"}, True)
    assert read("MIT AND GPL-3.0-only") == ({"mit", "gpl-3.0-only"}, False)
    assert read("(MIT AND GPL-2.0 WITH Classpath-exception-2.0) OR Apache-2.0 */")[1]
    assert license_scan.to_postfix("a OR b AND c") == ["a", "b", "c", "and", "or"]
    assert read("") is None and read("and") is None and read("(MIT or") == ({"mit"}, True)
    assert license_scan.Scanner().scan("// SPDX-License-Identifier: (MIT OR ISC)\nx")[5] == ["isc", "mit"]


PII = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def personal(t):
    out = []
    for kind, pattern in PII.items():
        for m in re.finditer(pattern, t or ""):
            d = re.sub("[^0-9]", "", m[0])
            luhn = sum((x * 2 - 9 if x > 4 else x * 2) if i % 2 else x for i, x in enumerate(map(int, reversed(d)))) % 10 == 0
            if (kind != "ip" or all(int(x) <= 255 for x in m[0].split("."))) and (kind != "card" or (16 <= len(d) <= 19 and luhn)) and (kind != "phone" or 8 <= len(d) <= 15):
                out.append((kind, m.start(), m.end()))
    return out


def test_personal_data(spark, docs, empty):
    for t, (spans,) in by_text(pii.find(docs), "pii").items():
        assert [tuple(s) for s in spans if s.kind in PII] == personal(t)
    left = pii.redact(docs, accepted=[])
    assert left.columns == docs.columns
    assert all(not personal(r.text) for r in left.collect()) and left.filter("text is null").count() == 1
    assert pii.find(empty).count() == 0 and pii.redact(empty).count() == 0
    seeds = [(i, f'x token = "{i:08x}{"0123456789abcdef" * 2}" y') for i in range(20)] + [(99, 'then token = "5f4dcc3b5aa765d61d8327deb882cf9" end, see page: 12345678')]
    rows = spark.createDataFrame(seeds, "doc_id long, text string")
    assert pii.bootstrap(rows) == ['token="']
    span = next(s for s in pii.find(rows).filter("doc_id = 99").first().pii if s.kind == "context")
    assert seeds[-1][1][span.start : span.end] == "5f4dcc3b5aa765d61d8327deb882cf9"
    joined = pii.Bootstrap(max_listed=0)  # contexts stay a table
    assert sorted(map(str, pii.find(rows, settings=joined).collect())) == sorted(map(str, pii.find(rows).collect()))
    assert sorted(pii.redact(rows, settings=joined).collect()) == sorted(pii.redact(rows).collect())


def test_conditions_on_redacted_text_keep_the_plan_small(docs):
    for made, condition in ((pii.redact(docs, accepted=['token="']), "text is null"), (pii.find(docs, accepted=['token="']), "size(pii) > 1")):
        size = lambda df: len(df._jdf.queryExecution().optimizedPlan().toString())
        assert size(made.filter(condition)) < 1.2 * size(made)


def test_chat_trees(spark):
    rows = [(1, 0, "user", "hi </s> <\\/s> [INST]"), (1, 1, "assistant", "a\nb [\\\\/INST]"), (1, 1, "assistant", "a\nb [\\\\/INST]"), (2, 5, None, None), (None, 0, "assistant", "x"), (3, None, "user\n2", "<s>"), (3, 2, "assistant", "")]
    rows += [(4, i, "assistant" if i % 2 else "user", f"turn {i} <s>") for i in range(200)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").repartition(3)
    got = {r.tree: r for r in reply_trees.with_turns(reply_trees.format_conversations(df)).collect()}
    assert set(got) == {1, 2, 3, 4, None}
    for key, r in got.items():
        mine = sorted((x for x in rows if x[0] == key), key=lambda x: (x[1] if x[1] is not None else -(1 << 62), x[2] or "", x[3] or ""))
        assert [tuple(t) for t in r.turns] == [(x[2] or "", x[3] or "") for x in mine]
        assert r.loss_text == "".join(x[3] or "" for x in mine if x[2] == "assistant")
        assert r.formatted.count("<s>") == r.formatted.count("</s>") == len(mine) and "[INST]" not in r.formatted
    tree = spark.createDataFrame([("t", 0, None, "user", "q", 1.0), ("t", 1, 0, "assistant", "bad", 0.1), ("t", 2, 0, "assistant", "good", 0.9), ("t", 3, 2, "user", "more", 0.5), ("t", 9, 9, "user", "loop", 5.0)], "k string, node long, parent long, role string, text string, score double")
    best = reply_trees.with_turns(reply_trees.format_paths(tree.withColumn("tree", F.lit(7)), per_tree=2)).orderBy("path").collect()
    assert [[t.text for t in r.turns] for r in best] == [["q", "good", "more"], ["q", "bad"]]


def test_rule_counts(docs, empty):
    def counts(t):
        t = t or ""
        w = re.findall(r"[^\x20\x09-\x0D]+", t)
        seen, dup = set(), 0
        for line in t.split("\n"):
            dup += bool(re.search(r"[^\x20\x09-\x0D]", line)) and line in seen
            seen.add(line)
        c = collections.Counter(zip(w, w[1:], w[2:]))
        again = {j for i in range(len(w) - 2) if c[tuple(w[i : i + 3])] > 1 for j in (i, i + 1, i + 2)}
        return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), dup, len(again)

    judged = weak_rules.score(docs)
    for t, got in by_text(judged, "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept").items():
        n = counts(t)
        failed = n[0] < 50 or 100 * n[4] > 50 * n[0]
        assert got[:6] == (*n, failed) and (not failed or not got[6])
    assert weak_rules.score(empty).count() == 0


def test_native_plans_run_no_python(docs):
    for df in (weak_rules.features(docs), pii.find(docs, accepted=["token=\""])):
        assert "Python" not in df._jdf.queryExecution().executedPlan().toString()


def test_language_of_held_out_documents(spark, medium, empty):
    docs = spark.read.parquet(f"{medium}/documents.parquet")
    held = F.crc32(F.col("doc_id").cast("string")) % 3 == 1
    found = langid.predict(docs, langid.fit(docs, ~held)).filter(held)
    assert found.filter("lang = lang_pred").count() >= 0.97 * found.count()
    assert found.filter("score < 0 or score > 1").isEmpty()
    odd = spark.createDataFrame([(1, None), (2, ""), (3, "12 !!")], "doc_id long, text string")
    assert {r.lang_pred for r in langid.predict(odd, None).collect()} == {"und"}
    assert {r.lang_pred for r in langid.predict(odd, langid.fit(docs, ~held)).collect()} == {"und"}
    assert langid.fit(empty, F.lit(True)) is None and langid.predict(empty, None).count() == 0


def test_quality_of_held_out_documents(spark, medium, empty):
    docs, labels = (spark.read.parquet(f"{medium}/{t}.parquet") for t in ("documents", "labels"))
    held = F.crc32(F.col("doc_id").cast("string")) % 5 == 0
    rows = quality_rff.with_statistics(docs.select("doc_id", "text")).drop("text")
    scored = quality_rff.score(rows, quality_rff.fit(rows, labels, ~held)).join(labels, "doc_id").filter(held)
    assert scored.filter("(score >= 0.3) = (quality = 1)").count() >= 0.95 * scored.count()
    assert quality_rff.fit(quality_rff.with_statistics(empty), labels, F.lit(True)) is None
    odd = quality_rff.score(quality_rff.with_statistics(spark.createDataFrame([(1, None), (2, "")], "doc_id long, text string")), None)
    assert [r.score for r in odd.collect()] == [0.5, 0.5]


def test_isotonic_is_monotone():
    import numpy as np

    rnd = np.random.default_rng(1)
    s = rnd.normal(size=400)
    steps, chances = quality_rff.isotonic(s, (rnd.random(400) < 1 / (1 + np.exp(-3 * s))).astype(float))
    assert (np.diff(steps) > 0).all() and (np.diff(chances) >= 0).all() and 0 < chances[0] and chances[-1] < 1


PAGE = "<html><head><title>T</title><script>var a='<p>no</p>'</script></head><body><nav><a href=x>Home</a></nav><div class='ad'>Buy</div>{}<footer>&copy; x</footer></body></html>"


def test_main_text(spark):
    body = "<article><h1>Head &amp; tail</h1><p>One  <b>two</b><br>three<p>Four &lt;5&gt;<div class='comments'><p>first!</p></div><form>mail</form></article>"
    assert html_blocks.main_text(PAGE.format(body)) == "Head & tail\nOne two three\nFour <5>"
    plain = f"<div id=content><h2>Title</h2><p>{'word ' * 60}</p><p>{'more ' * 60}</p></div><div class='sidebar'><p>{'side ' * 60}</p></div>"
    assert html_blocks.main_text(PAGE.format(plain)) == "\n".join(["Title", ("word " * 60).strip(), ("more " * 60).strip()])
    for broken in ("", "<", "<p", "a < b", "<article>", "</p></div>", "<!-- x", "<script>x"):
        html_blocks.main_text(broken)
    df = spark.createDataFrame([(1, None, "old"), (2, "", "old"), (3, PAGE.format(body), "old")], "page_id long, html string, text string")
    assert [r.text for r in html_blocks.extract(df).orderBy("page_id").collect()] == ["", "", "Head & tail\nOne two three\nFour <5>"]
    assert html_blocks.extract(df.limit(0)).count() == 0


def test_stretches_by_brute_force():
    rnd = random.Random(8)
    for _ in range(400):
        weights = [rnd.choice([0, 0, 0, 3, 20, 90, 300]) for _ in range(rnd.randrange(25))]
        window, n = 3, len(weights)
        sums = [sum(weights[i : i + window]) for i in range(n)]
        surge = html_blocks.surge_of(weights)
        assert html_blocks.window_sums(weights) == sums and surge == max(min(80, max(sums, default=0) / 4), max(sums, default=0) / 10)
        inside = [any(sums[j] >= min(10, surge) for j in range(max(0, i - 2), i + 1)) for i in range(n)]
        runs, i = [], 0
        while i < n:
            j = i
            while j < n and inside[j]:
                j += 1
            held = [k for k in range(i, j) if weights[k]]
            if held and max(sum(weights[max(held[0], k - 2) : k + 1]) for k in held) >= surge:
                runs.append((held[0], held[-1]))
            i = j + 1
        assert html_blocks.stretches(weights, surge) == runs


def test_surges_decide_on_marked_and_unmarked_pages():
    """Hand-labelled pages: each piece is (what it is, html); ``A`` pieces make the main text."""
    words_ = lambda n, w="word": " ".join([w] * n)
    para = [("A", f"<p>{words_(40, w)}</p>") for w in ("one", "two", "three")]
    links = [("x", f"<div><a href=x>{words_(3, w)}</a></div>") for w in "klmnop"]
    pages = {
        "article": ["<body><article>", ("A", "<h1>Head</h1>"), *para, "</article>", *links, "</body>"],
        "links at the end of an article": ["<article>", ("A", "<h1>Head</h1>"), *para, *links, "</article>"],
        "links within": ["<article>", *para, ("A", f"<p>See <a href=x>{words_(9)}</a></p>"), *para, "</article>"],
        "two parts around adverts": ["<div>", *para, *[("x", "<div class='ad'>Buy this now, it is cheap</div>")] * 6, *para, "</div>"],
        "has-sidebar": ["<div class='layout has-sidebar'><article>", ("A", "<h1>Head</h1>"), *para, "</article></div>"],
        "no-sidebar without marks": ["<div class='no-sidebar'>", ("A", "<h1>Head</h1>"), *para, "</div>"],
        "sidebar wrapper": ["<div class='content-sidebar-wrap'>", ("A", "<h1>Head</h1>"), *para, ("x", "<div class=sidebar>side</div>"), "</div><p>", ("x", "<a href=x>imprint</a>"), "</p>"],
        "short": [("A", "<h1>Hello</h1>"), ("A", "<p>short text only here.</p>")],
        "text beside a card": ["<article>", ("A", f"<p>{words_(30)}</p>"), "</article>", *links, ("A", f"<div>{words_(300, 'plain')}</div>")],
        "note beside an article": ["<article>", *para, "</article>", *links, ("x", "<div>All prices in euro</div>")],
        "comments": ["<article>", *para, "</article><div class='comments'>", ("x", f"<article><p>{words_(60)}</p></article>"), "</div>"],
        "only a named container": ["<div class='widget'>", ("A", f"<p>{words_(30)}</p>"), "</div>"],
        "repeated lines": ["<article>", *para, *para, "</article>"],
    }
    decided = 0
    for name, pieces in pages.items():
        page = "".join(p if isinstance(p, str) else p[1] for p in pieces)
        wanted = [" ".join(re.sub("<[^>]*>", "", p[1]).split()) for p in pieces if p[0] == "A" and not isinstance(p, str)]
        assert html_blocks.main_text(page) == "\n".join(wanted), name
        lines, around = html_blocks.lines_of(page)
        boiler = html_blocks.boilerplate(lines, around)
        decided += sum(not b and not k for b, k in zip(boiler, html_blocks.kept_lines(lines, around)))
    assert decided >= 25  # lines without any mark of boilerplate that the windows leave out


def test_deep_and_long_pages_take_linear_time():
    import time

    def seconds(n):
        began = time.process_time()
        assert html_blocks.main_text("<div class=menu><p>" * n + "<div><ul><li>" * n + "<p>some text here</p>" + "</div>" * n).endswith("some text here")
        assert html_blocks.main_text("<p>x <a title='y>z</a>" * n) is not None
        return time.process_time() - began

    seconds(500)
    assert seconds(16_000) < 16 * max(0.05, seconds(2_000))
    assert html_blocks.main_text(f"<article>{'<p>same line</p>' * 50_000}</article>").count("\n") == 49_999


def test_pipeline_against_its_parts(spark, small):
    import corpus_pipeline

    docs = spark.read.parquet(f"{small}/documents.parquet")
    found = {r.doc_id: r for r in corpus_pipeline.run(spark, small).collect()}
    bench = [words(r.text) for r in spark.read.parquet(f"{small}/benchmark.parquet").collect()]
    windows = {tuple(w[i : i + 10]) for w in bench for i in range(max(1, len(w) - 9))}
    classes = {r.doc_id: r.component_id for r in simhash.classes_of(docs).collect()}
    texts = {r.doc_id: r.text for r in docs.collect()}
    leaks = {d for d, t in texts.items() if any(tuple(words(t)[i : i + 10]) in windows for i in range(len(words(t)) - 9))}
    expected = {d for d, t in texts.items() if langid.has_letter(t or "") and classes[d] == d and d not in leaks}
    assert set(found) == expected
    clean = next(d for d in expected if not re.search("[0-9@+]", texts[d]))
    assert found[clean].decoded_sha256 == hashlib.sha256(texts[clean].encode()).hexdigest()
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language_id", "near_duplicates", "decontamination", "personal_data", "tokens"]
