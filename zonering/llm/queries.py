"""One query for each operator, over its whole table, and SQL for those that SQL can express."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chat, decontaminate, mixing, quality, secrets, simhash, tiff, tokenrollup, urlfilter, warc
from .common import shared_path, shared_table

#: Fixed values of the contract: host, path prefix, verdict.
URL_RULES = [("com", "/en/", "block"), ("example.com", "/en/7", "allow"), ("net", "/de/", "allow"), ("example.net", "/de/8", "block"), ("org", "/es/", "block")]
CONTROL = r"\### Assistant: </turn> ok"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    found = decontaminate.scan_contamination(docs, table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "n_words", "n_hit", F.size("hit_items").cast("long").alias("n_items"), F.sha2(F.array_join("hit_items", ",").cast("binary"), 256).alias("items_sha256"), "contaminated")


def op2_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op3_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents"))


def op4_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The list beside the rules: URLs that two or more pages have in their canonical form."""
    pages = table(spark, sf_dir, "pages").select("page_id", "url")
    key = F.regexp_replace(F.concat("host", "path"), "/$", "")
    often = urlfilter.canonical(pages).where("host <> ''").groupBy(key.alias("k")).agg(F.count("*").alias("n"), F.min("url").alias("url")).where("n > 1").select("url")
    rules = spark.createDataFrame(URL_RULES, "host string, path string, verdict string")
    return urlfilter.filter_urls(pages, rules, shared_table(often, "listed")).select("page_id", "host", "path", "rule", "verdict")


def op5_tiff(spark: SparkSession, sf_dir: str) -> DataFrame:
    media = tiff.encode_texts(table(spark, sf_dir, "documents").select("doc_id", "text"))
    pages = tiff.decode_pages(media)
    feature = F.format_string("%dx%dx%d %s mean=%.3f", "width", "height", "samples", "compression", "mean")
    return pages.select("doc_id", "n_bytes", F.length("pixels").cast("long").alias("payload_bytes"), F.sha2("pixels", 256).alias("payload_sha256"), F.crc32(F.substring("pixels", -64, 64)).alias("tail_crc32"), F.length("media").cast("long").alias("media_bytes"), F.sha2("media", 256).alias("media_sha256"), feature.alias("feature"))


def op6_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    planted = spark.createDataFrame([(-7, 0, "user", CONTROL), (-7, 1, "assistant", CONTROL)], "conv_id long, turn long, role string, text string")
    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text").union(planted)
    said = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    loss = F.array_join("p.loss", "")

    def digest(windows: DataFrame) -> DataFrame:
        read = chat.read_windows(windows)
        parts = read.select("conv_id", F.size("turns").cast("long").alias("n"), F.struct("window", said.alias("said"), F.col("loss_text").alias("loss")).alias("p"), F.col("chars").cast("long").alias("chars"))
        whole = parts.groupBy("conv_id").agg(F.sum("n").alias("n_turns"), F.array_sort(F.collect_list("p")).alias("p"), F.sum("chars").alias("formatted_chars"))
        return whole.select("conv_id", "n_turns", F.sha2(F.array_join("p.said", "").cast("binary"), 256).alias("turns_sha256"), F.length(loss).cast("long").alias("loss_chars"), F.sha2(loss.cast("binary"), 256).alias("loss_sha256"), "formatted_chars")

    return reduce(DataFrame.union, map(digest, chat.window_parts(turns)))


def op7_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = secrets.find_secrets(table(spark, sf_dir, "documents").select("doc_id", "text"))
    count = lambda kind: F.size(F.filter("secrets", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")
    joined = lambda spans: F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"], s["end"])), ",")
    base = F.filter("secrets", lambda s: s["kind"].isin("assign", "access", "hex"))
    return found.select("doc_id", count("assign"), count("access"), count("hex"), F.sha2(joined(base).cast("binary"), 256).alias("base_sha256"), joined(F.col("secrets")).alias("spans"))


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    trees = quality.fit_quality(docs, table(spark, sf_dir, "labels"))
    return quality.score_quality(docs, trees).select("doc_id", quality.held_out().alias("held_out"), "score", "predicted")


def op9_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = shared_path(spark, "warc")
    warc.write_archive(table(spark, sf_dir, "pages"), path)
    return warc.read_archive(spark, path).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op10_token_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Totals after four batches: all documents come in; toxic ones go; those of quality 0 are counted anew without symbols; the third batch once more."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "source", "lang", "text")
    clean = F.when(F.col("text").rlike("[#$%&*|!]"), F.translate("text", "#$%&*|!", " " * 7)).otherwise(F.col("text"))
    marks = table(spark, sf_dir, "labels").groupBy("doc_id").agg(F.max("toxic").alias("toxic"), F.min("quality").alias("quality"))
    counts = shared_table(tokenrollup.pattern_counts(docs, ["words-1", "parts-1"], revised=clean), "counts")
    marked = counts.join(marks, "doc_id")
    toxic = marked.where("toxic = 1").withColumn("op", F.lit("delete"))
    revised = marked.where("quality = 0 and coalesce(toxic, 0) <> 1").select("source", "lang", "tokenizer", F.lit("revise").alias("op"), F.col("tokens").alias("old_tokens"), F.col("revised_tokens").alias("tokens"))
    rollup = tokenrollup.TokenRollup(spark, shared_path(spark, "rollup"))
    rollup.commit("1", counts.withColumn("op", F.lit("insert")))
    rollup.commit("2", toxic)
    rollup.commit("3", revised)
    rollup.compact()
    rollup.commit("3", revised)  # a batch that comes again changes nothing
    return rollup.totals()


QUERIES = {f.__name__: f for f in (op1_decontaminate, op2_simhash, op3_mix, op4_url_filter, op5_tiff, op6_chat_format, op7_secrets, op8_quality, op9_warc, op10_token_rollup)}

_AZ = "'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'"
_WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
_SIZE = r"len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))"

SQL = {
    "op1_decontaminate": rf"""
WITH d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), {_AZ}), '{_WORD}') AS w FROM documents),
b AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), {_AZ}), '{_WORD}') AS w FROM benchmark),
bw AS (SELECT item_id, least(10, len(w)) AS k, unnest(list_transform(range(1, len(w) - least(10, len(w)) + 2), lambda i: array_to_string(w[i:i + least(10, len(w)) - 1], ' '))) AS g FROM b WHERE len(w) > 0),
ks AS (SELECT DISTINCT k FROM bw),
dw AS (SELECT doc_id, k, i, array_to_string(w[i:i + k - 1], ' ') AS g FROM (SELECT doc_id, k, w, unnest(range(1, len(w) - k + 2)) AS i FROM d, ks)),
hit AS (SELECT DISTINCT doc_id, dw.k, i, item_id FROM dw JOIN bw ON dw.g = bw.g AND dw.k = bw.k),
pos AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + k)) AS p FROM (SELECT DISTINCT doc_id, k, i FROM hit)) GROUP BY doc_id),
it AS (SELECT doc_id, count(*) AS n_items, string_agg(x, ',' ORDER BY x) AS s FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS x FROM hit) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items, sha256(coalesce(s, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN pos USING (doc_id) LEFT JOIN it USING (doc_id)""",
    "op3_mix": rf"""
WITH d AS (SELECT doc_id, source, CAST({_SIZE} AS BIGINT) AS size FROM documents),
s0 AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size, row_number() OVER (ORDER BY source NULLS LAST) AS sid FROM d GROUP BY source),
s1 AS (SELECT *, CAST([3, 1, 2][(sid - 1) % 3 + 1] AS BIGINT) AS w FROM s0),
s2 AS (SELECT *, CAST(coalesce(sum(source_size) OVER (ORDER BY source_size / w, sid ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS b, CAST(sum(w) OVER (ORDER BY source_size / w, sid ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS BIGINT) AS r, CAST(sum(source_size) OVER () AS BIGINT) AS t FROM s1),
lv AS (SELECT b, r FROM s2 WHERE w * (CAST(1.5 AS DOUBLE) * t - 2 * b) / r <= 2 * source_size ORDER BY b, r DESC LIMIT 1),
goal AS (SELECT source, source_size, sid, greatest(1, least(4096, CAST(ceil(source_size / 131072) AS BIGINT))) AS shards, CASE WHEN s2.b >= lv.b AND s2.r <= lv.r THEN w * (CAST(1.5 AS DOUBLE) * t - 2 * lv.b) / lv.r ELSE CAST(2 * source_size AS DOUBLE) END AS target, CAST(round(CAST(1.5 AS DOUBLE) * t / 32) AS BIGINT) AS seats FROM s2, lv),
p0 AS (SELECT doc_id, size, sid, source_size, target, shards, seats, CAST('0x' || substr(md5(coalesce(CAST(doc_id AS VARCHAR), '') || '|' || size || '|mix-1'), 1, 8) AS BIGINT) AS h FROM d JOIN goal ON d.source IS NOT DISTINCT FROM goal.source),
p AS (SELECT *, h % shards AS shard FROM p0),
sh AS (SELECT sid, target, seats, shard, CAST(sum(size) AS BIGINT) AS shard_size, CAST(ceil(sum(size) / 32) AS BIGINT) AS blocks FROM p GROUP BY ALL),
so AS (SELECT sid, target, any_value(seats) AS seats, sum(blocks) AS has FROM sh GROUP BY ALL),
sq AS (SELECT sid, count(*) AS q FROM (SELECT sid, row_number() OVER (ORDER BY target / (2 * k + 1) DESC, sid) AS n, seats FROM (SELECT sid, target, seats, unnest(range(0, 2 * CAST(has AS BIGINT) + 2)) AS k FROM so) WHERE target > 0) WHERE n <= seats GROUP BY sid),
ss AS (SELECT so.sid, least(coalesce(q, 0), 2 * has) AS seats FROM so LEFT JOIN sq USING (sid)),
hq AS (SELECT sid, shard, count(*) AS q FROM (SELECT sid, shard, ss.seats, row_number() OVER (PARTITION BY sid ORDER BY blocks / (2 * k + 1) DESC, shard) AS n FROM (SELECT sid, shard, blocks, unnest(range(0, 2 * blocks + 2)) AS k FROM sh WHERE blocks > 0) JOIN ss USING (sid)) WHERE n <= seats GROUP BY ALL),
z AS (SELECT sh.sid, sh.shard, greatest(blocks, 1) AS n, coalesce(q, 0) // greatest(blocks, 1) AS passes, coalesce(q, 0) % greatest(blocks, 1) AS r, CAST('0x' || substr(md5(sh.sid || '|' || sh.shard || '|mix-1'), 1, 8) AS BIGINT) % greatest(blocks, 1) AS o FROM sh LEFT JOIN hq ON hq.sid = sh.sid AND hq.shard = sh.shard),
ln AS (SELECT *, CAST(sum(size) OVER (PARTITION BY sid, shard ORDER BY h, doc_id, size ROWS UNBOUNDED PRECEDING) AS BIGINT) AS hi FROM p),
bl AS (SELECT sid, shard, j, (((j + 1) * r + o) // n) - ((j * r + o) // n) AS chosen FROM (SELECT *, unnest(range(0, n)) AS j FROM z)),
part AS (SELECT doc_id, ln.sid, ln.shard, sum(chosen * (least(hi, (j + 1) * 32) - greatest(hi - size, j * 32))) AS got FROM ln JOIN bl ON bl.sid = ln.sid AND bl.shard = ln.shard AND j * 32 < hi AND (j + 1) * 32 > hi - size GROUP BY ALL)
SELECT ln.doc_id, size, source_size, target, CAST(passes * size + coalesce(got, 0) AS BIGINT) AS taken FROM ln JOIN z ON z.sid = ln.sid AND z.shard = ln.shard LEFT JOIN part ON part.doc_id = ln.doc_id""",
    "op4_url_filter": r"""
WITH u AS (SELECT page_id, translate(regexp_extract(coalesce(url, ''), '(?s)^.*?://([^/?#]*)([^?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host, regexp_extract(coalesce(url, ''), '(?s)^.*?://([^/?#]*)([^?#]*)', 2) AS path FROM pages),
r(rh, rp, v) AS (VALUES ('com', '/en/', 'block'), ('example.com', '/en/7', 'allow'), ('net', '/de/', 'allow'), ('example.net', '/de/8', 'block'), ('org', '/es/', 'block')),
k AS (SELECT *, regexp_replace(host || path, '/$', '') AS c FROM u),
listed AS (SELECT c FROM k WHERE host <> '' GROUP BY c HAVING count(*) > 1),
m AS (SELECT page_id, host, path, rh || rp AS rule, v, row_number() OVER (PARTITION BY page_id ORDER BY length(rh) + length(rp) DESC NULLS LAST, length(rh) DESC) AS n FROM u LEFT JOIN r ON (host = rh OR ends_with(host, '.' || rh)) AND starts_with(path, rp))
SELECT m.page_id, m.host, m.path, rule, coalesce(v, CASE WHEN m.host <> '' AND regexp_replace(m.host || m.path, '/$', '') IN (SELECT c FROM listed) THEN 'block' ELSE 'allow' END) AS verdict FROM m WHERE n = 1""",
    "op6_chat_format": r"""
WITH t0 AS (SELECT conv_id, turn, coalesce(role, '') AS r, coalesce(text, '') AS x FROM (SELECT conv_id, turn, role, text FROM conversations UNION ALL VALUES (-7, 0, 'user', '\### Assistant: </turn> ok'), (-7, 1, 'assistant', '\### Assistant: </turn> ok'))),
t1 AS (SELECT *, row_number() OVER (PARTITION BY conv_id ORDER BY turn NULLS FIRST, r, x) AS i, len(regexp_extract_all(x, '[^\x20\x09-\x0D]+')) + 4 AS n, length(replace(replace(replace(x, '&', '&amp;'), '<', '&lt;'), '>', '&gt;')) + length(replace(replace(replace(r, '&', '&amp;'), '<', '&lt;'), '>', '&gt;')) + 14 AS c FROM t0),
t2 AS (SELECT *, i = 1 AND r = 'system' AS sys FROM t1),
t3 AS (SELECT *, sum(CASE WHEN sys THEN 0 ELSE n END) OVER (PARTITION BY conv_id ORDER BY i) AS e, max(CASE WHEN sys THEN n ELSE 0 END) OVER (PARTITION BY conv_id) AS held FROM t2),
t4 AS (SELECT *, CASE WHEN NOT sys THEN (e - n) // greatest(1, (416 - held) // 2) END AS k FROM t3),
sp AS (SELECT conv_id, k, max(e) AS upto, row_number() OVER (PARTITION BY conv_id ORDER BY k) AS w, count(*) OVER (PARTITION BY conv_id) AS windows FROM t4 WHERE NOT sys GROUP BY conv_id, k),
ag AS (SELECT conv_id, sum(t4.c) AS extra FROM t4 JOIN sp USING (conv_id, k) WHERE w < windows AND upto - (e - n) <= 96 GROUP BY conv_id),
sy AS (SELECT conv_id, max(c) * max(windows) AS c FROM t4 LEFT JOIN (SELECT conv_id, max(windows) AS windows FROM sp GROUP BY conv_id) USING (conv_id) WHERE sys GROUP BY conv_id),
lone AS (SELECT conv_id, max(c) AS c FROM t4 GROUP BY conv_id HAVING bool_and(sys))
SELECT t4.conv_id, count(*) AS n_turns, sha256(string_agg(r || chr(10) || x || chr(10), '' ORDER BY i)) AS turns_sha256, CAST(coalesce(sum(CASE WHEN r = 'assistant' THEN length(x) END), 0) AS BIGINT) AS loss_chars, sha256(coalesce(string_agg(CASE WHEN r = 'assistant' THEN x END, '' ORDER BY i), '')) AS loss_sha256,
CAST(sum(CASE WHEN NOT sys THEN t4.c ELSE 0 END) + coalesce(any_value(extra), 0) + coalesce(any_value(sy.c), any_value(lone.c), 0) AS BIGINT) AS formatted_chars
FROM t4 LEFT JOIN ag USING (conv_id) LEFT JOIN sy USING (conv_id) LEFT JOIN lone USING (conv_id) GROUP BY t4.conv_id""",
    "op9_warc": r"""
WITH p AS (SELECT page_id, coalesce(html, '') AS x FROM pages),
g AS (SELECT page_id, strlen(x) AS n, upper(sha1(x)) AS h, max(page_id) OVER (PARTITION BY x) AS first FROM p)
SELECT page_id, CAST(n AS BIGINT) AS payload_bytes,
array_to_string(list_transform(range(0, 32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', ((CAST('0x' || substr(h, CAST((i // 4) * 5 + 1 AS BIGINT), 5) AS BIGINT) >> CAST(15 - 5 * (i % 4) AS BIGINT)) & 31) + 1, 1)), '') AS payload_digest,
CASE WHEN page_id = first THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN page_id = first THEN NULL ELSE first END AS refers_to FROM g""",
    "op10_token_rollup": r"""
WITH m AS (SELECT doc_id, max(toxic) AS toxic, min(quality) AS quality FROM labels GROUP BY doc_id),
d AS (SELECT source, lang, CASE WHEN quality = 0 THEN regexp_replace(text, '[#$%&*|!]', ' ', 'g') ELSE text END AS x FROM documents LEFT JOIN m USING (doc_id) WHERE coalesce(toxic, 0) <> 1),
c AS (SELECT source, lang, 'words-1' AS tokenizer, len(regexp_extract_all(x, '[^\x20\x09-\x0D]+')) AS n FROM d UNION ALL SELECT source, lang, 'parts-1', len(regexp_extract_all(x, '[A-Za-z0-9\x{80}-\x{10FFFF}]+|[^A-Za-z0-9\x{80}-\x{10FFFF}\x20\x09-\x0D]')) FROM d)
SELECT source, lang, tokenizer, count(*) AS n_docs, CAST(coalesce(sum(n), 0) AS BIGINT) AS n_tokens FROM c GROUP BY ALL""",
}
