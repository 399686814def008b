"""The registered queries of the ten operators, and SQL for those that SQL can express."""

from __future__ import annotations

from gridslice import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridslice.llm import bpe, decontam, html_blocks, langid, license_scan, pii, quality_rff, reply_trees, simhash, weak_rules
from gridslice.llm.common import cut_lineage, read_table

RANKS = "byte_bpe_multi_50k.tiktoken"


def _remainder(n: int):
    return F.crc32(F.col("doc_id").cast("string")) % n


def op1_html_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = read_table(spark, sf_dir, "pages").select("page_id", "url", "html")
    return html_blocks.extract(pages).select("page_id", "url", "text", F.length("text").cast("long").alias("n_chars"))


def op2_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = _tokenizer_assets.path(RANKS)
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    decoded = bpe.round_trip(docs, path, _tokenizer_assets.PATTERN)
    ids = F.array_join(F.col("token_ids").cast("array<string>"), ",")
    return decoded.select("doc_id", F.size("token_ids").cast("long").alias("n_tokens"), F.sha2(ids, 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))


def op3_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = license_scan.scan(read_table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select(
        "doc_id", "n_words", "n_base", "first_word", "last_word", F.array_join("base_label_list", ",").alias("base_labels"), F.array_join("label_list", ",").alias("labels"), "score",
        F.array_join("expressions", "; ").alias("expressions"),
    )


def _span_text(spans):
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def op4_pii_bootstrap(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = pii.find(read_table(spark, sf_dir, "documents").select("doc_id", "text")).select("doc_id", "pii")
    of = lambda kind: F.filter("pii", lambda s: s["kind"] == kind)
    counts = [F.size(of(k)).cast("long").alias(f"n_{k}") for k in pii.BASE_KINDS]
    base = F.filter("pii", lambda s: s["kind"].isin(*pii.BASE_KINDS))
    return found.select("doc_id", *counts, F.sha2(_span_text(base), 256).alias("base_sha256"), _span_text(F.col("pii")).alias("spans"))


def op5_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = read_table(spark, sf_dir, "conversations").select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), "role", "text")
    added = spark.range(2).select(F.lit(-1).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit("</s>[INST] ok [/INST]").alias("text"))
    read = reply_trees.with_turns(reply_trees.format_conversations(rows.unionByName(added)))
    said = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return read.select(
        F.col("tree").alias("conv_id"), F.size("turns").cast("long").alias("n_turns"), F.sha2(said, 256).alias("turns_sha256"), F.length("loss_text").cast("long").alias("loss_chars"),
        F.sha2("loss_text", 256).alias("loss_sha256"), F.length("formatted").cast("long").alias("formatted_chars"),
    )


def op6_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    model = langid.fit(docs, _remainder(3) != 1)
    return langid.predict(docs.select("doc_id", "text"), model).select("doc_id", F.coalesce(_remainder(3) == 1, F.lit(False)).alias("held_out"), "lang_pred", "score")


def op7_quality_rff(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    rows = cut_lineage(quality_rff.with_statistics(docs).drop("text"))
    model = quality_rff.fit(rows, read_table(spark, sf_dir, "labels").select("doc_id", "quality"), _remainder(5) != 0)
    scored = quality_rff.score(rows, model)
    return scored.select("doc_id", F.coalesce(_remainder(5) == 0, F.lit(False)).alias("held_out"), "score", F.when(F.col("score") >= 0.3, 1).otherwise(0).alias("predicted"))


def op8_simhash_anchors(spark: SparkSession, sf_dir: str) -> DataFrame:
    classes = simhash.fingerprint_classes(read_table(spark, sf_dir, "documents").select("doc_id", "text"))
    return classes.select("doc_id", simhash.as_hex(F.col("fp")).alias("fingerprint"), "component_id")


def op9_weak_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    counted = cut_lineage(weak_rules.features(docs).drop("text"))
    judged = weak_rules.judge(counted, weak_rules.fit(counted))
    return judged.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", F.col("quality").alias("good_chance"))


def op10_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    found = decontam.contamination(docs, read_table(spark, sf_dir, "benchmark").select("item_id", "text"))
    ids = F.col("matches")["item_id"]
    places = F.array_join(F.transform("matches", lambda m: F.concat_ws(":", m["item_id"], m["item_word"].cast("string"), m["doc_word"].cast("string"), m["n_words"].cast("string"))), ",")
    return found.select(
        "doc_id", "n_words", "n_hit", F.size("matches").cast("long").alias("n_items"), F.sha2(F.array_join(ids, ","), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"),
        F.coalesce(F.array_max(F.col("matches")["n_words"]), F.lit(0)).cast("long").alias("longest_words"), places.alias("longest_matches"),
    )


def base_license_places(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The columns of op3 that SQL can check."""
    return op3_license_scan(spark, sf_dir).select("doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels")


def base_personal_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The columns of op4 that SQL can check."""
    return op4_pii_bootstrap(spark, sf_dir).drop("spans")


def base_rule_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The columns of op9 that SQL can check."""
    return op9_weak_quality_rules(spark, sf_dir).drop("kept", "good_chance")


def queries() -> dict:
    found = (op1_html_main_text, op2_byte_bpe, op3_license_scan, op4_pii_bootstrap, op5_chat_format, op6_language_id, op7_quality_rff, op8_simhash_anchors, op9_weak_quality_rules, op10_decontaminate, base_license_places, base_personal_spans, base_rule_counts)
    return {f.__name__: f for f in found}


_CHAT_SQL = r"""
WITH told AS (
  SELECT CAST(conv_id AS BIGINT) AS conv_id, CAST(turn AS BIGINT) AS turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, 0, 'user', '</s>[INST] ok [/INST]'
  UNION ALL SELECT -1, 1, 'assistant', '</s>[INST] ok [/INST]'
), sized AS (
  SELECT *, 8 + length(role) + length(regexp_replace(text, '([<\[])(\\*)(/?(?:s>|INST\]))', '\1\\\2\3', 'g')) AS chars FROM told
)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  CAST(coalesce(sum(length(text)) FILTER (WHERE role = 'assistant'), 0) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (WHERE role = 'assistant'), '')) AS loss_sha256,
  CAST(sum(chars) AS BIGINT) AS formatted_chars
FROM sized GROUP BY conv_id
"""

_LEAK_SQL = r"""
WITH item AS (
  SELECT row_number() OVER () AS b, CAST(item_id AS VARCHAR) AS item_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark
), win AS (
  SELECT b, item_id, o, array_to_string(w[o + 1 : o + 10], ' ') AS k, least(len(w), 10) AS size
  FROM item, unnest(range(greatest(len(w) - 9, 1))) AS r(o) WHERE len(w) > 0
), doc AS (
  SELECT row_number() OVER () AS rid, doc_id, coalesce(regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+'), []) AS w FROM documents
), sizes AS (SELECT DISTINCT size FROM win
), place AS (
  SELECT rid, i, size, array_to_string(w[i + 1 : i + size], ' ') AS k FROM doc, sizes, unnest(range(greatest(len(w) - size + 1, 0))) AS r(i)
), hit AS (SELECT rid, i, o, b, p.size, item_id FROM place p JOIN win USING (k)
), covered AS (SELECT rid, count(DISTINCT i + j) AS n_hit FROM hit, unnest(range(size)) AS s(j) GROUP BY rid
), run AS (SELECT *, i - row_number() OVER (PARTITION BY rid, b, i - o ORDER BY i) AS g FROM hit
), matched AS (SELECT rid, item_id, min(i) AS i, min(o) AS o, count(*) + max(size) - 1 AS n FROM run GROUP BY rid, item_id, b, i - o, g
), longest AS (SELECT * FROM matched QUALIFY row_number() OVER (PARTITION BY rid, item_id ORDER BY n DESC, i, o) = 1
), items AS (
  SELECT rid, count(*) AS n_items, string_agg(item_id, ',' ORDER BY item_id) AS ids, max(n) AS longest_words, string_agg(concat_ws(':', item_id, o, i, n), ',' ORDER BY item_id) AS matches
  FROM longest GROUP BY rid)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
  sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated,
  CAST(coalesce(longest_words, 0) AS BIGINT) AS longest_words, coalesce(matches, '') AS longest_matches
FROM doc LEFT JOIN covered USING (rid) LEFT JOIN items USING (rid)
"""


_LICENCE_SQL = r"""
WITH doc AS (
  SELECT row_number() OVER () AS rid, doc_id, coalesce(regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+'), []) AS w FROM documents
), phrase(words, size, label) AS (VALUES ('mit license', 2, 'mit'), ('apache license', 2, 'apache'), ('general public license', 3, 'gpl')
), place AS (SELECT rid, i, label FROM doc, unnest(range(len(w))) AS r(i), phrase WHERE w[i + size] = 'license' AND array_to_string(w[i + 1 : i + size], ' ') = words
), found AS (SELECT rid, count(*) AS n, min(i) AS lo, max(i) AS hi, string_agg(DISTINCT label, ',' ORDER BY label) AS labels FROM place GROUP BY rid)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n, 0) AS BIGINT) AS n_base, lo AS first_word, hi AS last_word, coalesce(labels, '') AS base_labels
FROM doc LEFT JOIN found USING (rid)
"""

_RULES_SQL = r"""
WITH doc AS (
  SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w,
    list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS l FROM documents
), win AS (SELECT rid, i, array_to_string(w[i + 1 : i + 3], ' ') AS k FROM doc, unnest(range(greatest(len(w) - 2, 0))) AS r(i)
), again AS (SELECT rid, i FROM (SELECT rid, i, count(*) OVER (PARTITION BY rid, k) AS n FROM win) WHERE n > 1
), covered AS (SELECT rid, count(DISTINCT i + j) AS n FROM again, unnest(range(3)) AS s(j) GROUP BY rid
), counted AS (
  SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(length(array_to_string(w, '')) AS BIGINT) AS word_chars, CAST(length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols,
    CAST(len(l) - len(list_distinct(l)) AS BIGINT) AS n_dup_lines, CAST(coalesce(n, 0) AS BIGINT) AS n_repeat_words FROM doc LEFT JOIN covered USING (rid))
SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM counted
"""

_FORMS = {
    "email": (r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+", "true"),
    "ip": (r"[0-9]+(?:\.[0-9]+)(?:\.[0-9]+)(?:\.[0-9]+)", "list_bool_and(list_transform(string_split(s, '.'), lambda x: length(ltrim(x, '0')) <= 3 AND CAST('0' || right(ltrim(x, '0'), 3) AS INT) <= 255))"),
    "card": (r"[0-9](?:[\x20-]?[0-9])+", "length(d) BETWEEN 16 AND 19 AND list_sum(list_transform(range(length(d)), lambda i: CASE WHEN i % 2 = 0 THEN CAST(substr(d, length(d) - i, 1) AS INT) ELSE 2 * CAST(substr(d, length(d) - i, 1) AS INT) - CASE WHEN CAST(substr(d, length(d) - i, 1) AS INT) > 4 THEN 9 ELSE 0 END END)) % 10 = 0"),
    "phone": (r"\+[0-9][\x20().0-9-]+[0-9]", "length(d) BETWEEN 8 AND 15"),
}


def _personal_sql() -> str:
    found = []
    for place, (kind, (form, holds)) in enumerate(_FORMS.items()):
        cut = f"SELECT rid, regexp_extract_all(t, '{form}') AS m, string_split_regex(t, '{form}') AS p FROM doc"
        spans = f"SELECT rid, m[i] AS s, regexp_replace(m[i], '[^0-9]', '', 'g') AS d, CAST(length(array_to_string(p[1 : i], '')) + length(array_to_string(m[1 : i - 1], '')) AS BIGINT) AS a FROM ({cut}), unnest(range(1, len(m) + 1)) AS r(i)"
        found.append(f"SELECT rid, {place} AS place, '{kind}' AS kind, a, a + length(s) AS b FROM ({spans}) WHERE {holds}")
    counts = ", ".join(f"count(*) FILTER (WHERE kind = '{kind}') AS n_{kind}" for kind in _FORMS)
    total = ", ".join(f"CAST(coalesce(n_{kind}, 0) AS BIGINT) AS n_{kind}" for kind in _FORMS)
    return (
        f"WITH doc AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS t FROM documents), span AS ({' UNION ALL '.join(found)}), "
        f"told AS (SELECT rid, {counts}, string_agg(concat_ws(':', kind, a, b), ',' ORDER BY place, a) AS spans FROM span GROUP BY rid) "
        f"SELECT doc_id, {total}, sha256(coalesce(spans, '')) AS base_sha256 FROM doc LEFT JOIN told USING (rid)"
    )


def oracle_sql() -> dict[str, str]:
    return {"op5_chat_format": _CHAT_SQL, "op10_decontaminate": _LEAK_SQL, "base_license_places": _LICENCE_SQL, "base_personal_spans": _personal_sql(), "base_rule_counts": _RULES_SQL}
