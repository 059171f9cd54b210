"""The queries of this subpackage, by the name under which they are registered, and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from gramlens.llm.decontaminate import UNITS


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    from gramlens.llm.pii import find_personal_data

    return find_personal_data(_table(spark, sf_dir, "documents"))


def op2_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    from gramlens.llm.repeats import remove_repeats

    return remove_repeats(_table(spark, sf_dir, "documents"), depth=200, with_bytes=False).drop("kept")


def op3_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    from gramlens.llm.decontaminate import find_contaminated

    return find_contaminated(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark")).drop("__k1", "__k2")


def op4_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from gramlens.llm.quality import judge, labelled_rows, learn

    docs = _table(spark, sf_dir, "documents")
    return judge(docs, learn(labelled_rows(docs, _table(spark, sf_dir, "labels"))))


def op5_license_notices(spark: SparkSession, sf_dir: str) -> DataFrame:
    from gramlens.llm.notices import find_notices

    return find_notices(_table(spark, sf_dir, "documents"))


def op6_line_spread(spark: SparkSession, sf_dir: str) -> DataFrame:
    from gramlens.llm.lines import remove_boilerplate

    done = remove_boilerplate(_table(spark, sf_dir, "documents"))
    return done.select("doc_id", F.col("__n_lines").alias("n_lines"), F.col("__n_removed").alias("n_removed"),
                       F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))


def op7_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    from gramlens.llm.neardup import near_duplicates

    return near_duplicates(_table(spark, sf_dir, "documents"), size=3, num=85, den=100).drop("links")


def op8_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    from gramlens.llm.warc import round_trip

    return round_trip(_table(spark, sf_dir, "pages"), least=0)


def op9_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from gramlens.llm.toxicity import score, train_from

    docs = _table(spark, sf_dir, "documents")
    model = train_from(docs, _table(spark, sf_dir, "labels"))
    return score(docs.select("doc_id", "text"), model).select(
        "doc_id", F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 3 == 1, F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"))


def op10_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from gramlens import _tokenizer_assets

    from gramlens.llm.bpe import encode_documents

    return encode_documents(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"), form="digests")


QUERIES = {
    "op1_pii": op1_pii,
    "op2_repeats": op2_repeats,
    "op3_decontaminate": op3_decontaminate,
    "op4_quality_rules": op4_quality_rules,
    "op5_license_notices": op5_license_notices,
    "op6_line_spread": op6_line_spread,
    "op7_near_duplicates": op7_near_duplicates,
    "op8_warc": op8_warc,
    "op9_toxicity": op9_toxicity,
    "op10_bpe": op10_bpe,
}

_BLANKS = "' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)"

_UNITS = ", ".join(f"'{u}'" for u in UNITS)
_TOKENS = r"""regexp_extract_all(lower(regexp_replace(replace(text, chr(1), ' '), '([\p{Ll}\p{N},;:] )(\p{Lu})', '\1' || chr(1) || '\2', 'g')), '[0-9]+(?:[.,][0-9]+)*|' || chr(1) || '?\p{L}+')"""
_TEMPLATE = f"""list_transform(raw, lambda t: CASE WHEN starts_with(t, chr(1)) THEN '<name>' WHEN t >= '0' AND t < ':' THEN '<num>' WHEN t IN ({_UNITS}) THEN '<unit>' ELSE t END)"""
_SLOT = f"(starts_with(said, chr(1)) OR said < ':' OR said IN ({_UNITS}))"
_BASE32 = """array_to_string(list_transform(range(0, 32), lambda i: substring('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567',
  (((CAST(('0x' || substring(sha1(p), 5 * i // 4 + 1, 2)) AS INTEGER)) >> (3 - CAST(5 * i % 4 AS INTEGER))) & 31) + 1, 1)), '')"""

ORACLES: dict[str, str] = {
    # Windows of 200 bytes in hexadecimal digits, told apart by their MD5; neighbouring ones are put together to runs.
    "op2_repeats": """
WITH rows AS (SELECT row_number() OVER () AS r, doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
windows AS (SELECT r, i, md5_number(substring(h, 2 * i - 1, 400)) AS g FROM (SELECT r, h, unnest(range(1, length(h) // 2 - 198)) AS i FROM rows)),
twice AS (SELECT r, i FROM windows WHERE g IN (SELECT g FROM windows GROUP BY g HAVING count(*) > 1)),
marked AS (SELECT *, CASE WHEN i - lag(i) OVER (PARTITION BY r ORDER BY i) <= 200 THEN 0 ELSE 1 END AS fresh FROM twice),
runs AS (SELECT r, min(i) AS a, max(i) + 199 AS z FROM (SELECT *, sum(fresh) OVER (PARTITION BY r ORDER BY i ROWS UNBOUNDED PRECEDING) AS k FROM marked) GROUP BY r, k),
before AS (SELECT r, a, z, coalesce(lag(z) OVER (PARTITION BY r ORDER BY a), 0) AS y FROM runs),
cut AS (SELECT r, count(*) AS n_spans, CAST(sum(z - a + 1) AS BIGINT) AS n_removed, max(z) AS last, string_agg(substring(h, 2 * y + 1, 2 * (a - y - 1)), '' ORDER BY a) AS head FROM before JOIN rows USING (r) GROUP BY r)
SELECT doc_id, length(h) // 2 AS n_bytes, coalesce(n_removed, 0) AS n_removed, coalesce(n_spans, 0) AS n_spans,
  sha256(unhex(coalesce(head, '') || substring(h, 2 * coalesce(last, 0) + 1))) AS kept_sha256 FROM rows LEFT JOIN cut USING (r)
""",
    # All pairs that share a shingle, counted; components by following links until nothing new is reached.
    "op7_near_duplicates": r"""
WITH RECURSIVE spoken AS (SELECT row_number() OVER () AS r, doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
sets AS (SELECT r, doc_id, CASE WHEN len(w) >= 3 THEN list_distinct(list_transform(range(1, len(w) - 1), lambda i: array_to_string(list_slice(w, i, i + 2), ' '))) WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END AS s FROM spoken),
parts AS (SELECT r, unnest(s) AS x FROM sets),
shared AS (SELECT a.r AS u, b.r AS v, count(*) AS n FROM parts a JOIN parts b ON a.x = b.x AND a.r <> b.r GROUP BY a.r, b.r),
links AS (SELECT u, v FROM shared JOIN sets a ON a.r = u JOIN sets b ON b.r = v WHERE 100 * n >= 85 * (len(a.s) + len(b.s) - n)),
reach AS (SELECT r, r AS m FROM sets UNION SELECT reach.r, v FROM reach JOIN links ON u = m),
least AS (SELECT reach.r, min(sets.doc_id) AS component_id FROM reach JOIN sets ON sets.r = m GROUP BY reach.r)
SELECT doc_id, CAST(len(s) AS BIGINT) AS n_shingles, component_id, doc_id IS NOT DISTINCT FROM component_id AS kept FROM sets JOIN least USING (r)
""",
    "op3_decontaminate": f"""
WITH items AS (SELECT DISTINCT item_id, raw FROM (SELECT item_id, {_TOKENS} AS raw FROM benchmark WHERE text IS NOT NULL) WHERE len(raw) > 0),
shaped AS (SELECT item_id, raw, {_TEMPLATE} AS t, len(raw) AS n, least(len(raw), 8) AS size FROM items),
parts AS (SELECT item_id, n, size, q, array_to_string(list_slice(t, q + 1, q + size), ' ') AS h, list_slice(raw, q + 1, q + size) AS said FROM shaped, unnest(range(0, n - size + 1)) AS u(q)),
texts AS (SELECT DISTINCT doc_id, text, {_TOKENS} AS raw FROM documents WHERE text IS NOT NULL),
seen AS (SELECT doc_id, text, size, p, array_to_string(list_slice(t, p + 1, p + size), ' ') AS h, list_slice(raw, p + 1, p + size) AS read
  FROM (SELECT *, {_TEMPLATE} AS t FROM texts) d, (SELECT DISTINCT size FROM shaped) z, unnest(range(0, len(raw) - size + 1)) AS u(p)),
met AS (SELECT s.doc_id, s.text, item_id, n, s.size, p - q AS diagonal, q, said, read FROM seen s JOIN parts b ON s.h = b.h AND s.size = b.size),
spread AS (SELECT DISTINCT doc_id, text, item_id, diagonal, q, n, size FROM met),
cover AS (SELECT doc_id, text, item_id, diagonal, n, sum(step) AS covered FROM (
  SELECT *, least(size, coalesce(lead(q) OVER (PARTITION BY doc_id, text, item_id, diagonal ORDER BY q) - q, size)) AS step FROM spread) GROUP BY ALL),
pairs AS (SELECT DISTINCT doc_id, text, item_id, diagonal, said, read FROM (SELECT doc_id, text, item_id, diagonal, unnest(said) AS said, unnest(read) AS read FROM met) WHERE {_SLOT}),
torn AS (SELECT DISTINCT doc_id, text, item_id, diagonal FROM pairs GROUP BY doc_id, text, item_id, diagonal, said HAVING count(*) > 1)
SELECT doc_id, item_id, CAST(max(n) AS BIGINT) AS n_tokens, CAST(max(covered) AS BIGINT) AS covered
FROM cover ANTI JOIN torn USING (doc_id, text, item_id, diagonal) WHERE covered >= 0.5 * n GROUP BY doc_id, text, item_id
""",
    "op8_warc": f"""
SELECT page_id, strlen(p) AS payload_bytes, {_BASE32} AS payload_digest, CASE WHEN page_id = most THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN page_id <> most THEN most END AS refers_to
FROM (SELECT page_id, coalesce(html, '') AS p, max(page_id) OVER (PARTITION BY coalesce(html, '')) AS most FROM pages)
""",
    "op6_line_spread": f"""
WITH lines AS (
  SELECT doc_id, coalesce(source, '') AS site, generate_subscripts(string_split(text, chr(10)), 1) AS p,
         unnest(string_split(text, chr(10))) AS raw FROM documents WHERE text IS NOT NULL),
marked AS (SELECT *, trim(raw, {_BLANKS}) AS line FROM lines),
bad AS (SELECT line, min(doc_id) AS keeper FROM marked WHERE line <> '' GROUP BY line HAVING count(DISTINCT site) >= 5),
judged AS (
  SELECT m.doc_id, m.p, m.raw, m.line, b.line IS NOT NULL AND NOT (m.doc_id = b.keeper AND
         row_number() OVER (PARTITION BY m.doc_id, m.line ORDER BY m.p) = 1) AS gone
  FROM marked m LEFT JOIN bad b USING (line))
SELECT d.doc_id, coalesce(j.n_lines, 0) AS n_lines, coalesce(j.n_removed, 0) AS n_removed, sha256(coalesce(j.body, '')) AS kept_sha256
FROM documents d LEFT JOIN (
  SELECT doc_id, count(*) FILTER (line <> '') AS n_lines, count(*) FILTER (gone) AS n_removed,
         string_agg(raw, chr(10) ORDER BY p) FILTER (NOT gone) AS body FROM judged GROUP BY doc_id) j USING (doc_id)
""",
}
