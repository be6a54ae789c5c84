"""The registered queries of the corpus operators, and SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .chat import format_turns, loss_texts, read_back

    said = "</s>[INST] ok [/INST]"
    extra = spark.createDataFrame([(-7, 0, "user", said), (-7, 1, "assistant", said)], "conv_id long, turn long, role string, text string")
    turns = table(spark, sf_dir, "conversations").select("conv_id", F.col("turn").cast("long").alias("turn"), "role", "text").unionByName(extra)
    out = loss_texts(format_turns(turns))
    back = F.transform(read_back(F.col("formatted")), lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n")))
    return out.withColumn("back", back).withColumn("loss", F.array_join("loss", "")).select(
        "conv_id",
        F.size("back").cast("long").alias("n_turns"),
        F.sha2(F.array_join("back", ""), 256).alias("turns_sha256"),
        F.length("loss").cast("long").alias("loss_chars"),
        F.sha2("loss", 256).alias("loss_sha256"),
        F.length("formatted").cast("long").alias("formatted_chars"),
    )


OP1_SQL = """
WITH rows_ AS (
  SELECT conv_id, CAST(turn AS BIGINT) AS turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL VALUES (-7, 0, 'user', '</s>[INST] ok [/INST]'), (-7, 1, 'assistant', '</s>[INST] ok [/INST]')),
e AS (
  SELECT *, length(regexp_replace(role, '(\\\\*)(</?s>|\\[/?INST\\]|<</?SYS>>|\\[/?ROLE\\])', '\\\\\\1\\2', 'g'))
          + length(regexp_replace(text, '(\\\\*)(</?s>|\\[/?INST\\]|<</?SYS>>|\\[/?ROLE\\])', '\\\\\\1\\2', 'g')) AS n FROM rows_)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  CAST(sum(CASE WHEN role = 'assistant' THEN length(text) ELSE 0 END) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  CAST(sum(n + 10 + 9 + 6) AS BIGINT) AS formatted_chars
FROM e GROUP BY conv_id
"""


def op2_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .near_dedup import near_duplicates

    found = near_duplicates(table(spark, sf_dir, "documents"), width=2, percent=80)
    return found.select("doc_id", "n_shingles", "component_id", "kept")


def op4_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Candidate pairs of documents and benchmark items, with the evidence and the verdict."""
    from .decontaminate import find_leaks

    return find_leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .toxicity import fit_toxicity, held_out, score_toxicity

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    scored = score_toxicity(docs, fit_toxicity(docs, table(spark, sf_dir, "labels")))
    return scored.select(
        "doc_id",
        held_out(F.col("doc_id")).alias("held_out"),
        F.col("toxicity_score").alias("score"),
        F.col("toxicity_predicted").alias("predicted"),
        F.col("toxicity_evidence").alias("evidence"),
    )


def op6_pack_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .packing import pack_documents

    return pack_documents(table(spark, sf_dir, "documents"), capacity=4096, end_id=1)


def op3_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .sharding import place

    return place(table(spark, sf_dir, "documents").select("doc_id"), "doc_id", [f"shard-{i:03d}" for i in range(64)])


def op7_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .licenses import scan_licenses

    return scan_licenses(table(spark, sf_dir, "documents"))


def op8_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .warc import archive_round_trip

    return archive_round_trip(spark, table(spark, sf_dir, "pages")).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op9_nearest_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .ann import nearest

    return nearest(table(spark, sf_dir, "embeddings"), every=20, k=20, relax=1.0)


#: The rules that the URL query applies.
URL_RULES = [("allow", "org", "/"), ("block", "example.org", "/es/"), ("block", "example.org", "/en/1"), ("allow", "com", "/fr/"), ("block", "com", "/de/")]


def op10_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .url_filter import judge_urls

    return judge_urls(table(spark, sf_dir, "pages"), URL_RULES).select("page_id", "host", "path", "rule", "verdict")


OP2_SQL = """
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
         '[\\x20\\x09-\\x0D]+'), lambda x: x <> '') AS words FROM documents),
s AS (
  SELECT doc_id, CASE WHEN len(words) = 0 THEN [] WHEN len(words) = 1 THEN words
         ELSE list_distinct(list_transform(range(1, len(words)), lambda i: words[i] || ' ' || words[i + 1])) END AS items FROM w),
item AS (SELECT doc_id, unnest(items) AS item FROM s),
pair AS (
  SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS shared FROM item a JOIN item b ON a.item = b.item AND a.doc_id < b.doc_id GROUP BY 1, 2),
link AS (
  SELECT a, b FROM pair JOIN s x ON x.doc_id = a JOIN s y ON y.doc_id = b WHERE 100 * shared >= 80 * (len(x.items) + len(y.items) - shared)),
edge AS (SELECT a, b FROM link UNION SELECT b, a FROM link),
reach AS (SELECT doc_id AS v, doc_id AS seen FROM s UNION SELECT v, e.b FROM reach JOIN edge e ON e.a = reach.seen)
SELECT s.doc_id, CAST(len(items) AS BIGINT) AS n_shingles, min(seen) AS component_id, s.doc_id = min(seen) AS kept
FROM s JOIN reach ON reach.v = s.doc_id GROUP BY s.doc_id, len(items)
"""


def license_sql() -> str:
    """All lines, paragraphs and whole texts against all templates, without any pruning."""
    from .licenses import TEMPLATES

    quoted = ", ".join(f"('{k}', '{v.replace(chr(39), chr(39) * 2)}')" for k, v in TEMPLATES.items())
    normal = "list_filter(string_split(regexp_replace(lower({}), '[^\\p{{L}}\\p{{N}}]+', ' ', 'g'), ' '), lambda w: w <> '')"
    grams = "CASE WHEN len(w) = 1 THEN w ELSE list_distinct(list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1])) END"
    return f"""WITH t AS (SELECT license, {grams} AS g FROM (SELECT license, {normal.format('template')} AS w FROM (VALUES {quoted}) v(license, template))),
unit AS (SELECT DISTINCT doc_id, unnest(list_concat(string_split(text, chr(10)), regexp_split_to_array(text, '\\n\\s*\\n'), [text])) AS unit FROM documents),
u AS (SELECT doc_id, unit, {grams} AS g FROM (SELECT doc_id, unit, {normal.format('unit')} AS w FROM unit)),
m AS (SELECT doc_id, license, unit, 2 * len(list_intersect(u.g, t.g)) / (len(u.g) + len(t.g)) AS dice FROM u CROSS JOIN t WHERE len(u.g) > 0)
SELECT doc_id, license, max(dice) AS dice, trim(arg_max(unit, (dice, -length(unit), unit))) AS unit, count(*) AS n_units FROM m WHERE dice >= 0.8 GROUP BY doc_id, license"""


def url_sql(depth: int = 4) -> str:
    """Rules, then the tree by levels; for paths of at most ``depth`` segments."""
    levels = ""
    for d in range(depth):
        levels += f"""
kid{d} AS (SELECT host, node, seg[{d + 1}] AS s, sum(lab) AS l, sum(bad) AS b, any_value(p) AS p FROM t{d} WHERE len(seg) > {d} GROUP BY ALL),
pair{d} AS (SELECT *, sum(l) OVER w - l AS ol, sum(b) OVER w - b AS ob, count(*) OVER w AS many FROM kid{d} WINDOW w AS (PARTITION BY host, node)),
told{d} AS (SELECT *, CASE WHEN many = 1 OR (l > 0 AND ol > 0 AND abs(b / greatest(l, 1) - ob / greatest(ol, 1)) >
  1.96 * sqrt(greatest((b + ob) * (l + ol - b - ob) / greatest(l + ol, 1) ** 2, 0.01) * (1 / greatest(l, 1) + 1 / greatest(ol, 1)))) THEN s ELSE '*' END AS name FROM pair{d}),
at{d} AS (SELECT host, node, s, name, (sum(b) OVER w + 4 * p) / (sum(l) OVER w + 4) AS q FROM told{d} WINDOW w AS (PARTITION BY host, node, name)),
t{d + 1} AS (SELECT t.host, seg, lab, bad, t.node || '/' || name AS node, q AS p FROM t{d} t JOIN at{d} a ON a.host = t.host AND a.node = t.node AND a.s = seg[{d + 1}] WHERE len(seg) > {d}
  UNION ALL SELECT host, seg, lab, bad, node, p FROM t{d} WHERE len(seg) <= {d}),"""
    return f"""
WITH u AS (SELECT page_id, translate(regexp_extract(coalesce(url, ''), '(?s)^.*?://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
  regexp_extract(coalesce(url, ''), '(?s)^.*?://[^/?#]*([^?#]*)', 1) AS path FROM pages),
rules(said, h, p) AS (VALUES ('allow', 'org', '/'), ('block', 'example.org', '/es/'), ('block', 'example.org', '/en/1'), ('allow', 'com', '/fr/'), ('block', 'com', '/de/')),
hit AS (SELECT u.*, h || p AS rule, said, row_number() OVER (PARTITION BY page_id, host, path ORDER BY length(h || p) DESC NULLS LAST, h || p DESC) AS k
  FROM u LEFT JOIN rules ON (host = h OR ends_with(host, '.' || h)) AND starts_with(path, p)),
r AS (SELECT page_id, host, path, rule, said, CASE said WHEN 'block' THEN 1 WHEN 'allow' THEN 0 END AS label,
  list_filter([string_split(regexp_replace(regexp_replace(regexp_replace(path, '/+$', ''), '/[0-9a-fA-F]{{12,}}($|[/.])', '/*\\1', 'g'), '/[^/.]*[0-9][^/.]*', '/*', 'g'), '/')[2:]], lambda x: true)[1] AS seg FROM hit WHERE k = 1),
c AS (SELECT host, seg, count(label) AS lab, coalesce(sum(label), 0) AS bad FROM r GROUP BY host, seg),
g AS (SELECT coalesce(sum(bad) / nullif(sum(lab), 0), 0) AS share FROM c),
t0 AS (SELECT host, seg, lab, bad, '' AS node, (sum(bad) OVER w + 4 * share) / (sum(lab) OVER w + 4) AS p FROM c, g WINDOW w AS (PARTITION BY host)),{levels}
node AS (SELECT host, seg, p FROM t{depth})
SELECT page_id, host, path, rule, coalesce(said, CASE WHEN p >= 0.5 THEN 'block' ELSE 'allow' END) AS verdict FROM r LEFT JOIN node USING (host, seg)
"""


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_chat_format": op1_chat_format,
        "op2_near_duplicates": op2_near_duplicates,
        "op3_sharding": op3_sharding,
        "op4_decontaminate": op4_decontaminate,
        "op5_toxicity": op5_toxicity,
        "op6_pack_documents": op6_pack_documents,
        "op7_license_scan": op7_license_scan,
        "op8_warc": op8_warc,
        "op9_nearest_vectors": op9_nearest_vectors,
        "op10_url_filter": op10_url_filter,
        "pipeline": pipeline,
    }


def oracle_sql() -> dict[str, str]:
    return {"op1_chat_format": OP1_SQL, "op2_near_duplicates": OP2_SQL, "op7_license_scan": license_sql(), "op10_url_filter": url_sql()}
