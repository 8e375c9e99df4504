"""Queries of the document operators, with production parameters, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chat, decontam, fingerprints, lm, neardup, phrases, pieces, pii, quality, suffixes
from .common import documents, table

Query = Callable[[SparkSession, str], DataFrame]


def op1_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.edited_fingerprints(documents(spark, sf_dir))


def op2_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pieces.piece_report(documents(spark, sf_dir))


def op3_lm_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm.score_documents(documents(spark, sf_dir), F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 7 != 2, F.lit(True)))


def op4_repeated_phrases(spark: SparkSession, sf_dir: str) -> DataFrame:
    return phrases.phrase_digest(documents(spark, sf_dir))


def op5_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.contamination_report(documents(spark, sf_dir), table(spark, sf_dir, "benchmark"))


def op6_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.quality_report(documents(spark, sf_dir), table(spark, sf_dir, "labels"))


def op7_repeated_strings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffixes.string_digest(documents(spark, sf_dir))


def op8_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_duplicates(documents(spark, sf_dir))


def op9_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    said = "\\### Assistant: </turn> ok"
    real = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    extra = spark.createDataFrame([(-7, 0, "user", said), (-7, 1, "assistant", said)], "conv_id long, turn long, role string, text string")
    return chat.conversation_digest(real.unionByName(extra))


def op10_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.personal_data_digest(documents(spark, sf_dir))


def chat_typed_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conversations with an image after the first half of each user text, sound before each assistant text, and a document at the end of each system text."""
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", F.coalesce("text", F.lit("")).alias("text"))
    half = F.floor(F.length("text") / 2).cast("int")
    name = F.concat_ws("/", F.col("conv_id").cast("string"), F.col("turn").cast("string"))

    def part(kind: str, text=None, a=None, b=None):
        none = F.lit(None)
        ref = none.cast("string") if kind == "text" else name
        return F.struct(F.lit(kind).alias("kind"), (none.cast("string") if text is None else text).alias("text"), ref.alias("ref"), (none if a is None else a).cast("double").alias("a"), (none if b is None else b).cast("double").alias("b"))

    text = F.col("text")
    parts = (
        F.when(F.col("role") == "user", F.array(part("text", F.left(text, half)), part("image", None, F.length(text), F.lit(30)), part("text", text.substr(half + 1, F.lit(2147483647)))))
        .when(F.col("role") == "assistant", F.array(part("audio", None, F.length(text) / 8), part("text", text)))
        .otherwise(F.array(part("text", text), part("document", None, F.col("turn") + 1)))
    )
    return chat.typed_digest(rows.select("conv_id", "turn", "role", parts.alias("parts")))


_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

OP4_SQL = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
x AS (SELECT doc_id, i, hash(array_to_string(w[i:i + 34], ' ')) AS h FROM d, unnest(range(1, len(w) - 33)) AS t(i) WHERE len(w) >= 35),
r AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY h) AS c FROM x) WHERE c > 1),
g AS (SELECT DISTINCT doc_id, unnest(range(i, i + 35)) AS p FROM r),
m AS (SELECT doc_id, list(p) AS gone, count(*) AS n FROM g GROUP BY doc_id),
k AS (SELECT d.doc_id, string_agg(w[p], ' ' ORDER BY p) AS kept
      FROM d, unnest(range(1, len(w) + 1)) AS t(p) ANTI JOIN g ON g.doc_id = d.doc_id AND g.p = t.p GROUP BY d.doc_id)
SELECT d.doc_id, len(w)::BIGINT AS n_words, coalesce(m.n, 0)::BIGINT AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256
FROM d LEFT JOIN m USING (doc_id) LEFT JOIN k USING (doc_id)
"""

OP5_SQL = rf"""
WITH d AS (SELECT doc_id, regexp_extract_all({_LOWER}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
b AS (SELECT item_id, regexp_extract_all({_LOWER}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
bw AS (SELECT DISTINCT item_id, least(10, len(w)) AS n, array_to_string(w[i:i + least(10, len(w)) - 1], ' ') AS k
       FROM b, unnest(range(1, len(w) - least(10, len(w)) + 2)) AS t(i) WHERE len(w) > 0),
ns AS (SELECT DISTINCT n FROM bw),
dw AS (SELECT doc_id, n, i, array_to_string(w[i:i + n - 1], ' ') AS k
       FROM d, ns, unnest(range(1, len(w) - n + 2)) AS t(i) WHERE len(w) >= n),
m AS (SELECT doc_id, item_id, i, dw.n AS n FROM dw JOIN bw ON dw.k = bw.k AND dw.n = bw.n),
h AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + n)) AS p FROM m) GROUP BY doc_id),
it AS (SELECT doc_id, count(*) AS n_items, string_agg(s, ',' ORDER BY s) AS items
       FROM (SELECT DISTINCT doc_id, item_id::VARCHAR AS s FROM m) GROUP BY doc_id)
SELECT d.doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
       sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN h USING (doc_id) LEFT JOIN it USING (doc_id)
"""

OP7_SQL = r"""
WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h, octet_length(encode(coalesce(text, ''))) AS n FROM documents),
c AS MATERIALIZED (SELECT doc_id, n, base, h[2 * base + 1:2 * base + 1398] AS piece FROM d, unnest(range(0, n - 199, 500)) AS t(base) WHERE n >= 200),
x AS (SELECT doc_id, base + j AS i, hash(piece[2 * j + 1:2 * j + 400]) AS k FROM c, unnest(range(0, least(500, n - 199 - base))) AS t(j)),
r AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY k) AS c FROM x) WHERE c > 1),
f AS (SELECT doc_id, i, coalesce((i > lag(i) OVER w + 200)::INT, 1) AS fresh FROM r WINDOW w AS (PARTITION BY doc_id ORDER BY i)),
g AS (SELECT doc_id, i, sum(fresh) OVER (PARTITION BY doc_id ORDER BY i) AS grp FROM f),
s AS (SELECT doc_id, min(i) AS a, max(i) + 200 AS b FROM g GROUP BY doc_id, grp),
p AS (SELECT doc_id, coalesce(lag(b) OVER (PARTITION BY doc_id ORDER BY a), 0) AS lo, a AS hi FROM s UNION ALL SELECT doc_id, max(b), NULL FROM s GROUP BY doc_id),
k AS (SELECT doc_id, string_agg(h[2 * lo + 1:2 * coalesce(hi, n)], '' ORDER BY lo) AS kept FROM p JOIN d USING (doc_id) GROUP BY doc_id),
m AS (SELECT doc_id, sum(b - a) AS gone, count(*) AS spans FROM s GROUP BY doc_id)
SELECT doc_id, n::BIGINT AS n_bytes, coalesce(gone, 0)::BIGINT AS n_removed, coalesce(spans, 0)::BIGINT AS n_spans, sha256(unhex(coalesce(kept, h))) AS kept_sha256
FROM d LEFT JOIN m USING (doc_id) LEFT JOIN k USING (doc_id)
"""

OP8_SQL = rf"""
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all({_LOWER}, '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, hash(array_to_string(w[i:i + least(5, len(w)) - 1], ' '), least(5, len(w))) AS h
      FROM d, unnest(range(1, len(w) - least(5, len(w)) + 2)) AS t(i) WHERE len(w) > 0),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
e AS (SELECT a.doc_id AS u, b.doc_id AS v, count(*) AS c FROM s a JOIN s b ON a.h = b.h AND a.doc_id <> b.doc_id GROUP BY ALL),
l AS (SELECT u, v FROM e JOIN n a ON a.doc_id = u JOIN n b ON b.doc_id = v WHERE 100 * c >= 75 * (a.n + b.n - c)),
r(doc_id, x) AS (SELECT doc_id, doc_id FROM d UNION SELECT r.doc_id, l.v FROM r JOIN l ON r.x = l.u)
SELECT doc_id, coalesce(n, 0)::BIGINT AS n_shingles, m AS component_id, doc_id = m AS kept
FROM (SELECT doc_id, min(x) AS m FROM r GROUP BY doc_id) LEFT JOIN n USING (doc_id)
"""

OP9_SQL = r"""
WITH c AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '\### Assistant: </turn> ok' UNION ALL SELECT -7, 1, 'assistant', '\### Assistant: </turn> ok'),
e AS (SELECT *, length(text) + 4 * (length(text) - length(replace(text, '&', ''))) + 3 * (length(text) - length(replace(text, '<', '')))
   + 3 * (length(text) - length(replace(text, '>', ''))) + 5 * (length(text) - length(replace(text, '"', ''))) AS n FROM c)
SELECT conv_id, count(*)::BIGINT AS n_turns,
       sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
       coalesce(sum(CASE WHEN role = 'assistant' THEN length(text) END), 0)::BIGINT AS loss_chars,
       sha256(coalesce(string_agg(CASE WHEN role = 'assistant' THEN text END, '' ORDER BY turn, role, text), '')) AS loss_sha256,
       sum(n + length(role) + length('<turn role="">') + length('</turn>') + 1)::BIGINT AS formatted_chars
FROM e GROUP BY conv_id
"""


TYPED_SQL = r"""
WITH c AS (SELECT conv_id, turn, role, coalesce(text, '') AS text, row_number() OVER (PARTITION BY conv_id ORDER BY turn, role, text) - 1 AS i FROM conversations),
p AS (SELECT *, conv_id || '/' || turn AS ref, length(text) // 2 AS half,
  CASE role WHEN 'user' THEN 'image' WHEN 'assistant' THEN 'audio' ELSE 'document' END AS kind, CASE role WHEN 'user' THEN 1 WHEN 'assistant' THEN 0 ELSE 1 END AS place,
  CASE role WHEN 'user' THEN ceil(length(text) / 14) * 3 WHEN 'assistant' THEN ceil(length(text) / 8 * 25) ELSE (turn + 1) * 256 END::BIGINT AS tokens FROM c),
q AS (SELECT *, kind || ':' || place || chr(10) AS mark,
  length(text) + 4 * (length(text) - length(replace(text, '&', ''))) + 3 * (length(text) - length(replace(text, '<', '')))
   + 3 * (length(text) - length(replace(text, '>', ''))) + 5 * (length(text) - length(replace(text, '"', ''))) AS n FROM p),
r AS (SELECT *, CASE role
  WHEN 'user' THEN CASE WHEN half > 0 THEN 'text:' || left(text, half) || chr(10) ELSE '' END || mark || CASE WHEN length(text) > half THEN 'text:' || substr(text, half + 1) || chr(10) ELSE '' END
  WHEN 'assistant' THEN mark || CASE WHEN text <> '' THEN 'text:' || text || chr(10) ELSE '' END
  ELSE CASE WHEN text <> '' THEN 'text:' || text || chr(10) ELSE '' END || mark END AS shown FROM q)
SELECT conv_id, sha256(string_agg(shown, '' ORDER BY i)) AS parts_sha256, count(*)::BIGINT AS n_attachments,
       string_agg(i || ':' || place || ':' || kind || ':' || ref || ':' || tokens, ',' ORDER BY i) AS attachments, sum(tokens)::BIGINT AS tokens,
       sum(n + length(kind) + length('< part=0/>') + length(role) + length('<turn role="">') + length('</turn>') + 1)::BIGINT AS formatted_chars
FROM r GROUP BY conv_id
"""


def queries() -> dict[str, Query]:
    return {
        "op1_fingerprints": op1_fingerprints,
        "op2_pieces": op2_pieces,
        "op3_lm_scores": op3_lm_scores,
        "op4_repeated_phrases": op4_repeated_phrases,
        "op5_decontamination": op5_decontamination,
        "op6_quality": op6_quality,
        "op7_repeated_strings": op7_repeated_strings,
        "op8_near_duplicates": op8_near_duplicates,
        "op9_chat_formatting": op9_chat_formatting,
        "op10_personal_data": op10_personal_data,
        "chat_typed_parts": chat_typed_parts,
    }


def oracle_sql() -> dict[str, str]:
    return {"op4_repeated_phrases": OP4_SQL, "op5_decontamination": OP5_SQL, "op7_repeated_strings": OP7_SQL, "op8_near_duplicates": OP8_SQL, "op9_chat_formatting": OP9_SQL, "chat_typed_parts": TYPED_SQL}
