"""One thin query for each operator, over whole tables, and SQL where SQL can express it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from .chat import CONTROL, END, TEXT, TURN, conversation_turns, format_turns, masked_text, parsed_turns
from .decontaminate import contaminated, decontaminate
from .licenses import scan_licenses
from .mixing import mix_sources, word_sizes
from .ngram_join import link_documents
from .katz import score_documents
from .labelled import fold, label_of
from .pairwise_quality import FOLDS, HELD_OUT, score_quality, train
from .pii import BASE_KINDS, find_private
from .quality_rules import quality_rules
from .substring_dedup import drop_repeats


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_winnowing_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decontaminate(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))
    return found.select(
        "doc_id",
        "n_words",
        "n_hit",
        F.size("item_ids").cast("bigint").alias("n_items"),
        F.sha2(F.array_join(F.array_sort("item_ids"), ",").cast("binary"), 256).alias("items_sha256"),
        contaminated().alias("contaminated"),
    )


def op2_entropy_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    sized = word_sizes(_table(spark, sf_dir, "documents"))
    return mix_sources(sized).select("doc_id", "size", "source_size", "target", "taken", "source", "copies")


def op3_anchor_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return drop_repeats(_table(spark, sf_dir, "documents"), digest=True)


def op4_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = conversation_turns(_table(spark, sf_dir, "conversations"))
    added = spark.sql("SELECT -1L AS conv_id, t.* FROM VALUES (0L, 'user', '</s>[INST] ok [/INST]'), (1L, 'assistant', '</s>[INST] ok [/INST]') AS t(turn, role, text)")
    turns = rows.where("n_turns > 0").select("conv_id", "turn", "role", "text")
    made = format_turns(turns.unionByName(added)).select(
        "conv_id",
        "formatted",
        parsed_turns(F.col("formatted")).alias("turns"),
        masked_text(F.col("formatted"), F.col("loss_spans")).alias("masked"),
    )
    digest = lambda c: F.sha2(c.cast("binary"), 256)
    formatted = made.select(
        "conv_id",
        F.size("turns").cast("bigint").alias("n_turns"),
        digest(F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")).alias("turns_sha256"),
        F.length("masked").cast("bigint").alias("loss_chars"),
        digest(F.col("masked")).alias("loss_sha256"),
        F.length("formatted").cast("bigint").alias("formatted_chars"),
    )
    # Records in unknown layouts (null n_turns) or without turns stay rows of their own.
    left = rows.where("n_turns IS NULL OR n_turns = 0").select("conv_id", "n_turns", *[F.lit(None).cast(formatted.schema[c].dataType).alias(c) for c in formatted.columns[2:]])
    return formatted.unionByName(left)


_ESCAPED = "{0}"
for _c in ("\\", *CONTROL):
    _ESCAPED = f"replace({_ESCAPED}, '{_c}', '{_c[0]}\\{_c[1:]}')" if _c != "\\" else "replace({0}, '\\', '\\\\')"

OP4_SQL = f"""
WITH rows AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, 0, 'user', '</s>[INST] ok [/INST]'
  UNION ALL SELECT -1, 1, 'assistant', '</s>[INST] ok [/INST]')
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text, '' ORDER BY turn, role, text)) AS turns_sha256,
  CAST(sum(CASE WHEN role = 'assistant' THEN length(text) ELSE 0 END) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(CASE WHEN role = 'assistant' THEN text END, '' ORDER BY turn, role, text), '')) AS loss_sha256,
  CAST(sum({len(TURN) + len(TEXT) + len(END)} + length({_ESCAPED.format('role')}) + length({_ESCAPED.format('text')})) AS BIGINT) AS formatted_chars
FROM rows GROUP BY conv_id"""


def op5_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return link_documents(_table(spark, sf_dir, "documents"))


def op6_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = scan_licenses(_table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.size("licenses").cast("bigint").alias("n_licenses"), F.array_join("licenses", ",").alias("licenses"), F.array_join(F.transform("containments", lambda x: F.format_number(x, 4)), ",").alias("containments"))


def op7_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    trusted = label_of(_table(spark, sf_dir, "labels"), "quality")
    return quality_rules(_table(spark, sf_dir, "documents"), trusted)


def op8_pairwise_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    ranker = train(docs, label_of(_table(spark, sf_dir, "labels"), "quality"))
    return score_quality(docs, ranker).select("doc_id", (fold("doc_id", FOLDS) == HELD_OUT).alias("held_out"), "score", "predicted")


def op9_pii_semicrf(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find_private(_table(spark, sf_dir, "documents"))
    count = lambda k: F.size(F.filter("base_spans", lambda x: x["kind"] == k)).cast("bigint").alias(f"n_{k}")
    listed = lambda c: F.array_join(F.transform(c, lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))), ",")
    return found.select("doc_id", *[count(k) for k in BASE_KINDS], F.sha2(listed("base_spans").cast("binary"), 256).alias("base_sha256"), listed("spans").alias("spans"))


def op10_katz_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_documents(_table(spark, sf_dir, "documents"), fold("doc_id", 7) == 2)


def queries() -> dict:
    named = [op1_winnowing_decontamination, op2_entropy_mixing, op3_anchor_substring_dedup, op4_chat_formatting, op5_ngram_jaccard_join, op6_license_scan, op7_quality_rules, op8_pairwise_quality, op9_pii_semicrf, op10_katz_lm]
    return {f.__name__: f for f in named}


_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_ALNUM = r"'[^\x00-\x2F\x3A-\x60\x7B-\x7F]+'"
_SPACED = r"'[^\x20\x09-\x0D]+'"

OP1_SQL = f"""
WITH items AS (SELECT item_id, regexp_extract_all({_LOWER}, {_ALNUM}) AS l FROM benchmark),
iw AS (SELECT DISTINCT item_id, n, array_to_string(l[s:s + n - 1], ' ') AS k FROM (SELECT item_id, l, least(13, len(l)) AS n, unnest(range(1, len(l) - least(13, len(l)) + 2)) AS s FROM items WHERE len(l) > 0)),
docs AS (SELECT doc_id, regexp_extract_all({_LOWER}, {_ALNUM}) AS l FROM documents),
dw AS (SELECT doc_id, n, s, array_to_string(l[s:s + n - 1], ' ') AS k FROM (SELECT doc_id, l, n, unnest(range(1, len(l) - n + 2)) AS s FROM docs, (SELECT DISTINCT n FROM iw) WHERE len(l) >= n)),
hit AS (SELECT dw.doc_id, dw.s, dw.n, iw.item_id FROM dw JOIN iw USING (n, k)),
covered AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(s, s + n)) AS p FROM hit) GROUP BY 1),
named AS (SELECT doc_id, count(*) AS n_items, string_agg(i, ',' ORDER BY i) AS ids FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS i FROM hit) GROUP BY 1)
SELECT doc_id, CAST(len(l) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(l) AS contaminated
FROM docs LEFT JOIN covered USING (doc_id) LEFT JOIN named USING (doc_id)"""

OP3_SQL = f"""
WITH docs AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), {_SPACED}) AS l FROM documents),
win AS (SELECT doc_id, s, md5(array_to_string(l[s:s + 49], ' ')) AS k FROM (SELECT doc_id, l, unnest(range(1, len(l) - 48)) AS s FROM docs WHERE len(l) >= 50)),
first AS (SELECT k, min(doc_id) AS d FROM win GROUP BY k),
gone AS (SELECT DISTINCT doc_id, unnest(range(s, s + 50)) AS p FROM win JOIN first USING (k) WHERE d < doc_id),
words AS (SELECT doc_id, unnest(l) AS w, unnest(range(1, len(l) + 1)) AS p FROM docs),
kept AS (SELECT doc_id, count(*) AS n, string_agg(w, ' ' ORDER BY p) AS t FROM words ANTI JOIN gone USING (doc_id, p) GROUP BY 1)
SELECT doc_id, CAST(len(l) AS BIGINT) AS n_words, CAST(len(l) - coalesce(n, 0) AS BIGINT) AS n_removed, sha256(coalesce(t, '')) AS kept_sha256 FROM docs LEFT JOIN kept USING (doc_id)"""

OP5_SQL = f"""
WITH RECURSIVE docs AS (SELECT doc_id, regexp_extract_all({_LOWER}, {_SPACED}) AS l FROM documents),
sh AS (SELECT DISTINCT doc_id, array_to_string(l[s:s + 3], ' ') AS k FROM (SELECT doc_id, l, unnest(range(1, greatest(len(l) - 2, 2))) AS s FROM docs WHERE len(l) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM sh GROUP BY 1),
pairs AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM sh a JOIN sh b USING (k) WHERE a.doc_id <> b.doc_id GROUP BY 1, 2),
links AS (SELECT a, b FROM pairs JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 85 * (x.n + y.n - c)),
reach(a, b) AS (SELECT doc_id, doc_id FROM docs UNION SELECT r.a, l.b FROM reach r JOIN links l ON r.b = l.a)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, c.component_id FROM docs d LEFT JOIN n USING (doc_id) JOIN (SELECT a AS doc_id, min(b) AS component_id FROM reach GROUP BY 1) c USING (doc_id)"""


def oracle_sql() -> dict[str, str]:
    return {"op1_winnowing_decontamination": OP1_SQL, "op3_anchor_substring_dedup": OP3_SQL, "op4_chat_formatting": OP4_SQL, "op5_ngram_jaccard_join": OP5_SQL}
