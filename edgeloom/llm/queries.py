"""The registered queries of this subpackage and, where SQL can express them, their oracles.

Each query applies its operator with production parameters to its whole table.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import mixing

    return mixing.mix_sizes(_table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op2_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import suffix_dedup

    return suffix_dedup.removal_report(_table(spark, sf_dir, "documents"))


def op3_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import warc

    return warc.archive_pages(_table(spark, sf_dir, "pages")).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op4_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import packing

    return packing.pack_documents(_table(spark, sf_dir, "documents"))


def op5_ogg_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import ogg
    from ..storage import materialize

    # stored, and read back from the shared folder
    return ogg.media_features(materialize(ogg.to_media(_table(spark, sf_dir, "documents")), "media"))


def op6_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import licenses

    return licenses.scan(_table(spark, sf_dir, "documents"))


def op7_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import langid

    return langid.identify(_table(spark, sf_dir, "documents"))


def op8_html_extract(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import html_extract

    return html_extract.extract(_table(spark, sf_dir, "pages"))


def op9_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import ngram_join

    return ngram_join.near_duplicates(_table(spark, sf_dir, "documents"))


def op10_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import exact_dedup

    return exact_dedup.dedup_index(_table(spark, sf_dir, "documents"))


def _op1_sql(rounds: int = 3) -> str:
    chain, source = [], "sized"
    for r in range(rounds):
        # a pool per round, its running sum in hash order, and what the budget leaves
        chain.append(f"pool{r} AS (SELECT d.sk, d.size, d.h, b.budget FROM sized d JOIN left{r} b USING (sk)" + (f" WHERE d.h >= b.cut AND d.size <= b.budget" if r else "") + ")")
        chain.append(f"run{r} AS (SELECT *, sum(size) OVER (PARTITION BY sk ORDER BY h RANGE UNBOUNDED PRECEDING) AS thru FROM pool{r})")
        chain.append(f"cut{r} AS (SELECT b.sk, b.budget AS room, coalesce(min(CASE WHEN thru > r.budget THEN r.h END), 281474976710656) AS cut, b.budget - coalesce(sum(CASE WHEN thru <= r.budget THEN r.size END), 0) AS rest FROM left{r} b LEFT JOIN run{r} r USING (sk) GROUP BY b.sk, b.budget)")
        chain.append(f"left{r + 1} AS (SELECT sk, cut, rest AS budget FROM cut{r})")
    hit = " OR ".join([f"d.h < c0.cut"] + [f"(d.size <= c{r}.room AND d.h < c{r}.cut)" for r in range(1, rounds)])
    joins = " ".join(f"JOIN cut{r} c{r} USING (sk)" for r in range(rounds))
    return f"""
WITH sized AS (
  SELECT doc_id, source, CASE WHEN source IS NULL THEN '0' ELSE '1' || source END AS sk,
         coalesce(len(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+')), 0)::BIGINT AS size,
         ('0x' || substr(md5(doc_id::VARCHAR), 1, 12))::BIGINT AS h
  FROM documents),
per AS (SELECT sk, source, sum(size)::DOUBLE AS s, row_number() OVER (ORDER BY source NULLS LAST) AS turn FROM sized GROUP BY sk, source),
weighed AS (SELECT *, (1 + (turn - 1) % 3)::DOUBLE AS w, 3.0::DOUBLE * s AS most, sum(s) OVER () AS total FROM per),
levels AS (
  SELECT *, most / w < (total - coalesce(sum(most) OVER (ORDER BY most / w, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
                     / (sum(w) OVER () - coalesce(sum(w) OVER (ORDER BY most / w, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)) AS capped
  FROM weighed),
goal AS (
  SELECT sk, s, CASE WHEN capped THEN most ELSE w * (total - sum(CASE WHEN capped THEN most ELSE 0 END) OVER ())
                     / sum(CASE WHEN capped THEN 0 ELSE w END) OVER () END AS target
  FROM levels),
passes AS (SELECT *, CASE WHEN s > 0 THEN floor(target / s) ELSE 0 END::BIGINT AS p FROM goal),
left0 AS (SELECT sk, 0::BIGINT AS cut, greatest(0, floor(target - p * s))::BIGINT AS budget FROM passes),
{', '.join(chain)}
SELECT d.doc_id, d.size, g.s::BIGINT AS source_size, g.target AS target,
       (d.size * (g.p + CASE WHEN {hit} THEN 1 ELSE 0 END))::BIGINT AS taken
FROM sized d JOIN passes g USING (sk) {joins}
"""


def _op6_sql() -> str:
    from . import licenses

    s = "lower(coalesce(text, ''))"
    for a, b in licenses.EQUIVALENTS:
        s = f"replace({s}, '{a}', '{b}')"
    s = f"regexp_replace({s}, '(?m)^[^\\p{{L}}\\p{{N}}\\n]*(copyright|\\(c\\)|©)[^\\n]*$', '', 'g')"
    s = f"regexp_replace({s}, '[^\\p{{L}}\\p{{N}}\\n]+', ' ', 'g')"
    known = ", ".join(f"('{d}', '{n}')" for d, n in sorted({(licenses.sha256(licenses.canonical(t).encode()).hexdigest(), n) for n, t in licenses.LICENCES}))
    return f"""
WITH known(digest, licence) AS (VALUES {known}),
lines AS (SELECT doc_id, list_transform(string_split({s}, chr(10)), lambda x: trim(x)) AS lines FROM documents),
texts AS (SELECT doc_id, lines, sha256(coalesce(array_to_string(list_filter(lines, lambda x: x <> ''), ' '), '')) AS digest FROM lines),
hits AS (SELECT l.doc_id, count(*) AS n, string_agg(DISTINCT k.licence, ',' ORDER BY k.licence) AS names
         FROM (SELECT doc_id, unnest(lines) AS line FROM lines) l JOIN known k ON sha256(l.line) = k.digest GROUP BY l.doc_id)
SELECT t.doc_id, t.digest, k.licence, coalesce(h.n, 0)::BIGINT AS n_notices, h.names AS notices
FROM texts t LEFT JOIN known k USING (digest) LEFT JOIN hits h USING (doc_id)
"""


OP10_SQL = """
WITH d AS (SELECT doc_id, length(coalesce(text, '')) AS n, regexp_replace(coalesce(text, ''), '[\\x20\\x09-\\x0D]+', '', 'g') AS norm FROM documents),
k AS (SELECT doc_id, norm, first_value(doc_id) OVER (PARTITION BY norm ORDER BY n DESC, doc_id) AS keep_id, count(*) OVER (PARTITION BY norm) AS group_size FROM d)
SELECT doc_id, keep_id, group_size::BIGINT AS group_size, doc_id = keep_id AS kept, sha256(norm) AS text_sha256 FROM k
"""

OP3_SQL = """
WITH p AS (SELECT page_id, strlen(coalesce(html, ''))::BIGINT AS payload_bytes, sha1(coalesce(html, '')) AS payload_digest FROM pages),
g AS (SELECT *, CASE WHEN payload_bytes >= 1000 THEN max(page_id) OVER (PARTITION BY payload_digest, payload_bytes) END AS lead_id FROM p)
SELECT page_id, payload_bytes, payload_digest,
       CASE WHEN lead_id IS NOT NULL AND lead_id <> page_id THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN lead_id <> page_id THEN lead_id END::BIGINT AS refers_to
FROM g
"""

QUERIES = {
    "op1_mixing": op1_mixing,
    "op2_suffix_dedup": op2_suffix_dedup,
    "op3_warc": op3_warc,
    "op4_packing": op4_packing,
    "op5_ogg_media": op5_ogg_media,
    "op6_license_scan": op6_license_scan,
    "op7_language_id": op7_language_id,
    "op8_html_extract": op8_html_extract,
    "op9_ngram_join": op9_ngram_join,
    "op10_exact_dedup": op10_exact_dedup,
}


def oracles() -> dict[str, str]:
    return {"op1_mixing": _op1_sql(), "op3_warc": OP3_SQL, "op6_license_scan": _op6_sql(), "op10_exact_dedup": OP10_SQL}
