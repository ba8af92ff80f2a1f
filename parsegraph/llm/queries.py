"""Contract queries of the training-data operators: thin digests of what the operators return, and SQL where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontam, html, packing, quality, secrets, simhash, substring_dedup, token_counts, topk, warc
from .common import cut, table


def tokenizer_file(name: str) -> str:
    """Where the public tokenizer files are installed; pass another path to the operators where they are elsewhere."""
    from parsegraph import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def op1_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html.extract_main_text(table(spark, sf_dir, "pages"))


def op2_exact_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = table(spark, sf_dir, "embeddings")
    return topk.top_k(vectors, vectors.where("vec_id % 50 = 0"))


def op3_warc_fixity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Audit of a replica in which the first byte of every 97th record's body has rotted: one row for each record."""
    pages = table(spark, sf_dir, "pages").select("page_id", "url", "html")
    rotten = pages.withColumn("html", F.when((F.col("page_id") % 97 == 13) & (F.length("html") > 0), F.concat(F.lit("~"), F.expr("substring(html, 2)"))).otherwise(F.col("html")))
    ours = cut(warc.leaves(pages))  # hashed once; the trees and the result read the leaves
    damaged, _ = warc.audit(ours, cut(warc.leaves(rotten)))
    return ours.join(damaged.withColumn("damaged", F.lit(True)), ["segment", "leaf"], "left").select("page_id", "segment", "leaf", "offset", "length", "digest", F.coalesce("damaged", F.lit(False)).alias("damaged"))


def op4_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"), tokenizer_file("word_bpe_49k.json")).drop("ids")


def op5_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decontam.find_contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"))


def op6_simhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op7_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.count_tokens(table(spark, sf_dir, "documents"), tokenizer_file("piece_bpe_32k.model"))


def op8_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = secrets.find_secrets(table(spark, sf_dir, "documents"))
    of_kind = lambda k: F.size(F.filter("base", lambda x: x["kind"] == k)).cast("long")
    return found.select("doc_id", of_kind(0).alias("n_assign"), of_kind(1).alias("n_access"), of_kind(2).alias("n_hex"), F.sha2(secrets.listed(F.col("base")), 256).alias("base_sha256"), secrets.listed(F.array_sort(F.concat("base", "added"))).alias("spans"))


def op9_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return quality.score(docs, quality.train(docs, table(spark, sf_dir, "labels")))


def op10_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = substring_dedup.remove_repeats(table(spark, sf_dir, "documents"))
    return found.select("doc_id", "n_words", "n_removed", F.sha2("kept_text", 256).alias("kept_sha256"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    own = [op1_html_extraction, op2_exact_topk, op3_warc_fixity, op4_packing, op5_decontamination, op6_simhash_dedup, op7_token_counts, op8_secret_scan, op9_quality, op10_substring_dedup]
    return {f.__name__: f for f in own}


_OP2 = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)::BIGINT) AS v FROM embeddings
           WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id, list_dot_product(q.v::DOUBLE[], c.v::DOUBLE[])::BIGINT AS score
      FROM v q JOIN v c ON q.vec_id <> c.vec_id WHERE q.vec_id % 50 = 0),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INTEGER AS rank FROM s)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5
"""

_OP3 = r"""
WITH r AS (SELECT page_id, html, concat_ws(chr(13) || chr(10), 'WARC/1.0', 'WARC-Type: resource', 'WARC-Record-ID: <urn:page:' || coalesce(page_id::VARCHAR, '') || '>',
    'WARC-Target-URI: ' || coalesce(url, ''), 'Content-Type: text/html', 'Content-Length: ' || octet_length(encode(coalesce(html, '')))::VARCHAR)
    || chr(13) || chr(10) || chr(13) || chr(10) || coalesce(html, '') AS body FROM pages),
d AS (SELECT page_id, coalesce(page_id // 1024, -1) AS segment, (octet_length(encode(body)) + 4)::BIGINT AS length, sha256(body) AS digest,
      coalesce(page_id % 97 = 13 AND length(html) > 0, false) AS damaged FROM r)
SELECT page_id, segment, (row_number() OVER w - 1)::BIGINT AS leaf,
  (sum(length) OVER (PARTITION BY segment ORDER BY page_id, digest ROWS UNBOUNDED PRECEDING) - length)::BIGINT AS offset, length, digest, damaged
FROM d WINDOW w AS (PARTITION BY segment ORDER BY page_id, digest)
"""

_OP5 = r"""
WITH words AS (SELECT 'd' AS side, doc_id::VARCHAR AS id, row_number() OVER () AS k, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w, doc_id FROM documents),
items AS (SELECT item_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark WHERE text IS NOT NULL),
pats AS (SELECT DISTINCT item_id, least(10, len(w)) AS m, array_to_string(list_slice(w, i, i + least(10, len(w)) - 1), ' ') AS p
         FROM items, unnest(range(1, greatest(len(w) - 9, 1) + 1)) AS u(i) WHERE len(w) > 0),
lens AS (SELECT DISTINCT m FROM pats),
wins AS (SELECT k, doc_id, m, i, array_to_string(list_slice(w, i, i + m - 1), ' ') AS p
         FROM (SELECT k, doc_id, w, m, unnest(range(1, len(w) - m + 2)) AS i FROM words, lens WHERE len(w) >= m)),
hits AS (SELECT wins.k, wins.i, wins.m, pats.item_id FROM wins JOIN pats USING (m, p)),
cov AS (SELECT k, count(DISTINCT j) AS n_hit FROM (SELECT k, unnest(range(i, i + m)) AS j FROM (SELECT DISTINCT k, i, m FROM hits)) GROUP BY k),
its AS (SELECT k, count(*) AS n_items, string_agg(x, ',' ORDER BY x) AS listed FROM (SELECT DISTINCT k, coalesce(item_id::VARCHAR, 'null') AS x FROM hits) GROUP BY k)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
       sha256(coalesce(listed, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM words LEFT JOIN cov USING (k) LEFT JOIN its USING (k)
"""

_OP10 = r"""
WITH t AS (SELECT row_number() OVER () AS k, doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
win AS (SELECT k, i, sha256(array_to_string(list_slice(w, i, i + 34), ' ')) AS h FROM (SELECT k, w, unnest(range(1, len(w) - 33)) AS i FROM t WHERE len(w) >= 35)),
rep AS (SELECT k, i FROM win WHERE h IN (SELECT h FROM win GROUP BY h HAVING count(*) > 1)),
gone AS (SELECT DISTINCT k, unnest(range(i, i + 35)) AS j FROM rep),
kept AS (SELECT t.k, string_agg(x.word, ' ' ORDER BY x.j) AS body, count(*) AS n
         FROM t, LATERAL (SELECT unnest(t.w) AS word, unnest(range(1, len(t.w) + 1)) AS j) x
         WHERE NOT EXISTS (SELECT 1 FROM gone g WHERE g.k = t.k AND g.j = x.j) GROUP BY t.k)
SELECT doc_id, len(w)::BIGINT AS n_words, (len(w) - coalesce(n, 0))::BIGINT AS n_removed, sha256(coalesce(body, '')) AS kept_sha256
FROM t LEFT JOIN kept USING (k)
"""


def oracle_sql() -> dict[str, str]:
    return {"op2_exact_topk": _OP2, "op3_warc_fixity": _OP3, "op5_decontamination": _OP5, "op10_substring_dedup": _OP10}
