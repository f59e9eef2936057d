"""The operators' queries over the given tables, with their SQL where SQL can say it."""

from __future__ import annotations

from pyspark.sql import functions as F

from netquery.llm import brown_lm, decontam, jaccard_rtree, lang_gru, line_dedup, packing, sharding, topk_blocks, url_filter, warc_zip
from netquery.llm.common import table


def op1_sampled_splitters(spark, sf_dir):
    return sharding.shard_documents(table(spark, sf_dir, "documents"))


def op2_zip_archives(spark, sf_dir):
    back = warc_zip.round_trip(table(spark, sf_dir, "pages"))
    return back.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op3_brown_classes(spark, sf_dir):
    return brown_lm.held_out_scores(table(spark, sf_dir, "documents"))


def op4_line_bitmaps(spark, sf_dir):
    kept = line_dedup.dedup_lines(table(spark, sf_dir, "documents"))
    return kept.select("doc_id", "n_lines", "n_dropped", F.sha2(F.coalesce("text", F.lit("")).cast("binary"), 256).alias("kept_sha256"))


def op5_prefix_windows(spark, sf_dir):
    return decontam.judge(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op6_count_vectors(spark, sf_dir):
    return jaccard_rtree.near_duplicates(table(spark, sf_dir, "documents"))


def op7_length_buckets(spark, sf_dir):
    packed = packing.pack(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return packed.select("doc_id", "length", "bucket", "boundary", "batch", "slot", "padding")


def op8_url_vocabulary(spark, sf_dir):
    return url_filter.judge_urls(table(spark, sf_dir, "pages")).select("page_id", "host", "path", "rule", "verdict")


def op9_byte_gru(spark, sf_dir):
    return lang_gru.identify(table(spark, sf_dir, "documents"))


def op10_topk_blocks(spark, sf_dir):
    found = topk_blocks.top_k(table(spark, sf_dir, "embeddings"), lambda i: i % 100 == 0, k=10)
    return found.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


ZIP_SQL = """
WITH p AS (SELECT page_id, coalesce(html, '') AS t FROM pages),
d AS (SELECT page_id, strlen(t) AS payload_bytes, sha1(t) AS payload_digest FROM p),
h AS (SELECT *, CASE WHEN payload_bytes >= 1000 THEN max(page_id) OVER (PARTITION BY payload_digest) ELSE page_id END AS carrier FROM d)
SELECT page_id, payload_bytes, payload_digest, CASE WHEN carrier = page_id THEN 'response' ELSE 'revisit' END AS record_type,
    CASE WHEN carrier <> page_id THEN carrier END AS refers_to FROM h"""

LINES_SQL = """
WITH lines AS (SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS pos FROM documents),
keyed AS (SELECT *, translate(trim(line, chr(32) || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key FROM lines),
often AS (SELECT key, max(doc_id) AS keeper FROM keyed WHERE length(key) >= 20 GROUP BY key HAVING count(DISTINCT doc_id) >= 3),
judged AS (SELECT k.*, o.keeper IS NOT NULL AND k.doc_id <> o.keeper AS gone FROM keyed k LEFT JOIN often o ON k.key = o.key)
SELECT doc_id, count(*) AS n_lines, CAST(count(*) FILTER (gone) AS BIGINT) AS n_dropped,
    sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (NOT gone), '')) AS kept_sha256 FROM judged GROUP BY doc_id"""

WINDOWS_SQL = r"""
WITH dw AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS ws FROM documents),
bw AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS ws FROM benchmark),
w AS (SELECT DISTINCT item_id, len(ws[i:i+12]) AS n, array_to_string(ws[i:i+12], ' ') AS s FROM (SELECT item_id, ws, unnest(range(1, greatest(len(ws) - 12, 1) + 1)) AS i FROM bw WHERE len(ws) > 0)),
d AS (SELECT doc_id, i, n, array_to_string(ws[i:i+n-1], ' ') AS s FROM (SELECT doc_id, ws, n, unnest(range(1, len(ws) - n + 2)) AS i FROM dw, (SELECT DISTINCT n FROM w))),
hits AS (SELECT doc_id, i, d.n, item_id FROM d JOIN w ON d.s = w.s AND d.n = w.n),
covered AS (SELECT doc_id, count(DISTINCT p) AS c FROM (SELECT doc_id, unnest(range(i, i + n)) AS p FROM hits) GROUP BY doc_id),
items AS (SELECT doc_id, count(*) AS c, string_agg(CAST(item_id AS VARCHAR), ',' ORDER BY CAST(item_id AS VARCHAR)) AS ids FROM (SELECT DISTINCT doc_id, item_id FROM hits) GROUP BY doc_id)
SELECT dw.doc_id, len(ws) AS n_words, coalesce(covered.c, 0) AS n_hit, coalesce(items.c, 0) AS n_items, sha256(coalesce(ids, '')) AS items_sha256,
    coalesce(covered.c, 0) > 0 AND 20 * coalesce(covered.c, 0) >= len(ws) AS contaminated
FROM dw LEFT JOIN covered ON dw.doc_id = covered.doc_id LEFT JOIN items ON dw.doc_id = items.doc_id"""


def _url_sql() -> str:
    term = "CASE WHEN regexp_matches(lower(url), '(^|[^a-z0-9]){}([^a-z0-9]|$)') THEN 1 ELSE 0 END"
    strict, soft = (" + ".join(term.format(t) for t in terms) for terms in (url_filter.STRICT, url_filter.SOFT))
    rules = "\n".join(
        f"WHEN (host = '{h}' OR ends_with(host, '.{h}')) AND starts_with(path, '{p}') THEN '{verdict} {h}{p}'"
        for verdict, h, p in sorted(url_filter.RULES, key=lambda r: -len(r[1] + r[2]))
    )
    return f"""
    WITH cut AS (SELECT page_id, url, CASE WHEN instr(url, '://') > 0 THEN regexp_extract(substr(url, instr(url, '://') + 3), '^[^?#]*') ELSE '' END AS rest FROM pages),
    parts AS (SELECT page_id, url, translate(split_part(rest, '/', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
        CASE WHEN instr(rest, '/') > 0 THEN substr(rest, instr(rest, '/')) ELSE '' END AS path FROM cut),
    ruled AS (SELECT *, CASE {rules} END AS hit, {strict} AS hard, {soft} AS mild FROM parts)
    SELECT page_id, host, path, split_part(hit, ' ', 2) AS rule,
        CASE WHEN hit IS NOT NULL THEN split_part(hit, ' ', 1) WHEN hard > 0 OR mild >= 2 THEN 'block' ELSE 'allow' END AS verdict FROM ruled"""


TOPK_SQL = """
WITH whole AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(1024.0::DOUBLE * x::DOUBLE) AS BIGINT)) AS v FROM embeddings
    WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
scored AS (SELECT q.vec_id AS query_id, c.vec_id, CAST(list_inner_product(q.v::DOUBLE[], c.v::DOUBLE[]) AS BIGINT) AS score
    FROM whole q JOIN whole c ON q.vec_id <> c.vec_id WHERE q.vec_id % 100 = 0),
ranked AS (SELECT *, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank FROM scored)
SELECT query_id, rank, vec_id, score FROM ranked WHERE rank <= 10"""

QUERIES = {f.__name__: f for f in (op1_sampled_splitters, op2_zip_archives, op3_brown_classes, op4_line_bitmaps, op5_prefix_windows, op6_count_vectors, op7_length_buckets, op8_url_vocabulary, op9_byte_gru, op10_topk_blocks)}


def oracles() -> dict[str, str]:
    return {"op2_zip_archives": ZIP_SQL, "op4_line_bitmaps": LINES_SQL, "op5_prefix_windows": WINDOWS_SQL, "op8_url_vocabulary": _url_sql(), "op10_topk_blocks": TOPK_SQL}
