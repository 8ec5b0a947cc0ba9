"""The thin queries of the ten operators, and SQL for those that SQL can express."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from bitjoin.llm import decontamination, lines, mixing, neardup, quality, rules, runindex, substrings, tokens, warc


def _read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def op1_substrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substrings.deduplicate(_read(spark, sf_dir, "documents"), span=50)


def op2_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    from bitjoin import _tokenizer_assets

    return tokens.tokenize(_read(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


def op3_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.classify(_read(spark, sf_dir, "documents"), _read(spark, sf_dir, "labels"))


def op4_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.archive_and_read(_read(spark, sf_dir, "pages"))


def op5_neardup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_duplicates(_read(spark, sf_dir, "documents"), width=2, percent=80)


def op6_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rules.judge(_read(spark, sf_dir, "documents"), _read(spark, sf_dir, "labels"))


def op7_runindex(spark: SparkSession, sf_dir: str) -> DataFrame:
    return runindex.deduplicate(_read(spark, sf_dir, "documents"), span=200)


def op8_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lines.deduplicate(_read(spark, sf_dir, "documents"), threshold=10)


def op9_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontamination.contamination(_read(spark, sf_dir, "documents"), _read(spark, sf_dir, "benchmark"))


def op10_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(_read(spark, sf_dir, "documents"))


OP9_SQL = r"""
WITH d AS (SELECT doc_id, coalesce(regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+'), []) AS ws FROM documents),
b AS (SELECT item_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS ws FROM benchmark),
g AS (SELECT DISTINCT item_id, least(len(ws), 10) AS m, array_to_string(ws[i : i + least(len(ws), 10) - 1], ' ') AS piece
      FROM (SELECT item_id, ws, unnest(range(1, greatest(len(ws) - 9, 1) + 1)) AS i FROM b WHERE len(ws) > 0)),
p AS (SELECT doc_id, m, i, array_to_string(ws[i : i + m - 1], ' ') AS piece
      FROM (SELECT doc_id, ws, m, unnest(range(1, len(ws) - m + 2)) AS i FROM d, (SELECT DISTINCT m FROM g) WHERE len(ws) >= m)),
h AS (SELECT doc_id, p.m, i, item_id FROM p JOIN g ON p.m = g.m AND p.piece = g.piece),
c AS (SELECT doc_id, count(DISTINCT spot) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + m)) AS spot FROM h) GROUP BY doc_id),
n AS (SELECT doc_id, count(DISTINCT item_id) AS n_items, string_agg(DISTINCT item_id::VARCHAR, ',' ORDER BY item_id::VARCHAR) AS items FROM h GROUP BY doc_id)
SELECT d.doc_id, len(ws)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
       sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN c USING (doc_id) LEFT JOIN n USING (doc_id)
"""

OP10_SQL = r"""
WITH d AS (SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size, md5(concat_ws(':', coalesce(doc_id::VARCHAR, '-'), '42')) AS turn FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size, count(*) AS source_docs FROM d GROUP BY source),
w AS (SELECT *, row_number() OVER (ORDER BY source NULLS LAST) AS place FROM s),
v AS (SELECT *, 1 + (place - 1) % 3 AS weight FROM w),
o AS (SELECT *, source_size * 3 * sum(weight) OVER (ORDER BY source_size / weight, place ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING)
        <= weight * (sum(source_size) OVER () - coalesce(sum(source_size * 3) OVER (ORDER BY source_size / weight, place ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)) AS stops FROM v),
t AS (SELECT *, CASE WHEN stops THEN (source_size * 3)::DOUBLE ELSE
        weight::DOUBLE * (sum(source_size) OVER () - coalesce(sum(CASE WHEN stops THEN source_size * 3 END) OVER (), 0))::DOUBLE / (sum(CASE WHEN NOT stops THEN weight END) OVER ())::DOUBLE END AS target,
        (sum(source_size) OVER ())::BIGINT // 32 AS seats FROM o),
tb AS (SELECT *, CASE WHEN seats > 0 AND sum(target) OVER () > 0 THEN target * seats::DOUBLE / sum(target) OVER () ELSE 0 END AS ideal,
        CASE WHEN seats > 0 THEN count(*) OVER () / (seats::DOUBLE * 2) ELSE 0 END AS slack FROM t),
tc AS (SELECT *, greatest(0, floor(ideal * (1 - slack) - 0.5) - 1)::BIGINT AS sure, CASE WHEN ideal > 0 THEN (ceil(ideal * (1 + slack) + 0.5) + 1)::BIGINT ELSE 0 END AS most FROM tb),
td AS (SELECT *, seats - sum(sure) OVER () AS left_over FROM tc),
tq AS (SELECT place, left_over, row_number() OVER (ORDER BY target / (j * 2 + 1)::DOUBLE DESC, place, j) AS best FROM (SELECT place, target, left_over, unnest(range(sure, most)) AS j FROM td)),
q AS (SELECT td.*, sure + coalesce(more, 0) AS source_seats, ceil(source_docs / 2048)::BIGINT AS shards FROM td LEFT JOIN (SELECT place, count(*) AS more FROM tq WHERE best <= left_over GROUP BY place) USING (place)),
l AS (SELECT doc_id, size, turn, q.place AS source_place, source_size, target, source_seats, ('0x' || substr(turn, 1, 8))::BIGINT % shards AS shard FROM d JOIN q ON d.source IS NOT DISTINCT FROM q.source),
h AS (SELECT source_place, shard, shard // 4096 AS bundle, sum(size)::BIGINT AS shard_size, min(source_seats) AS source_seats FROM l GROUP BY ALL),
g AS (SELECT source_place, bundle, sum(shard_size)::BIGINT AS bundle_size, min(source_seats) AS seats FROM h GROUP BY ALL),
gb AS (SELECT *, CASE WHEN seats > 0 AND sum(bundle_size) OVER g > 0 THEN bundle_size::DOUBLE * seats::DOUBLE / (sum(bundle_size) OVER g)::DOUBLE ELSE 0 END AS ideal,
        CASE WHEN seats > 0 THEN count(*) OVER g / (seats::DOUBLE * 2) ELSE 0 END AS slack FROM g WINDOW g AS (PARTITION BY source_place)),
gc AS (SELECT *, greatest(0, floor(ideal * (1 - slack) - 0.5) - 1)::BIGINT AS sure, CASE WHEN ideal > 0 THEN (ceil(ideal * (1 + slack) + 0.5) + 1)::BIGINT ELSE 0 END AS most FROM gb),
gd AS (SELECT *, seats - sum(sure) OVER (PARTITION BY source_place) AS left_over FROM gc),
gq AS (SELECT source_place, bundle, left_over, row_number() OVER (PARTITION BY source_place ORDER BY bundle_size::DOUBLE / (j * 2 + 1)::DOUBLE DESC, bundle, j) AS best FROM (SELECT source_place, bundle, bundle_size, left_over, unnest(range(sure, most)) AS j FROM gd)),
gw AS (SELECT gd.*, sure + coalesce(more, 0) AS won FROM gd LEFT JOIN (SELECT source_place, bundle, count(*) AS more FROM gq WHERE best <= left_over GROUP BY ALL) USING (source_place, bundle)),
k AS (SELECT h.source_place, h.bundle, shard, shard_size, won AS seats FROM h JOIN gw ON h.source_place = gw.source_place AND h.bundle = gw.bundle),
kb AS (SELECT *, CASE WHEN seats > 0 AND sum(shard_size) OVER g > 0 THEN shard_size::DOUBLE * seats::DOUBLE / (sum(shard_size) OVER g)::DOUBLE ELSE 0 END AS ideal,
        CASE WHEN seats > 0 THEN count(*) OVER g / (seats::DOUBLE * 2) ELSE 0 END AS slack FROM k WINDOW g AS (PARTITION BY source_place, bundle)),
kc AS (SELECT *, greatest(0, floor(ideal * (1 - slack) - 0.5) - 1)::BIGINT AS sure, CASE WHEN ideal > 0 THEN (ceil(ideal * (1 + slack) + 0.5) + 1)::BIGINT ELSE 0 END AS most FROM kb),
kd AS (SELECT *, seats - sum(sure) OVER (PARTITION BY source_place, bundle) AS left_over FROM kc),
kq AS (SELECT source_place, bundle, shard, left_over, row_number() OVER (PARTITION BY source_place, bundle ORDER BY shard_size::DOUBLE / (j * 2 + 1)::DOUBLE DESC, shard, j) AS best FROM (SELECT source_place, bundle, shard, shard_size, left_over, unnest(range(sure, most)) AS j FROM kd)),
kw AS (SELECT kd.*, sure + coalesce(more, 0) AS won FROM kd LEFT JOIN (SELECT source_place, bundle, shard, count(*) AS more FROM kq WHERE best <= left_over GROUP BY ALL) USING (source_place, bundle, shard)),
f AS (SELECT l.*, shard_size, won * 32 AS quota, coalesce(sum(size) OVER (PARTITION BY source_place, shard ORDER BY turn, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before,
        CASE WHEN shard_size > 0 THEN won * 32 // shard_size ELSE 0 END AS passes FROM l JOIN kw USING (source_place, shard))
SELECT doc_id, size, source_size, target,
       least(size * 3, passes * size + greatest(0, least(size, quota - passes * shard_size - before)))::BIGINT AS taken FROM f
"""

OP8_SQL = r"""
WITH l AS (SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, unnest(range(len(string_split(coalesce(text, ''), chr(10))))) AS i FROM documents),
k AS (SELECT doc_id, i, line, translate(regexp_replace(line, '^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$', '', 'g'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key FROM l),
f AS (SELECT key FROM k WHERE key <> '' GROUP BY key HAVING count(DISTINCT doc_id) >= 10)
SELECT doc_id, count(*) AS n_lines, count(f.key) AS n_dropped, sha256(coalesce(string_agg(line, chr(10) ORDER BY i) FILTER (f.key IS NULL), '')) AS kept_sha256
FROM k LEFT JOIN f USING (key) GROUP BY doc_id
"""

OP4_SQL = r"""
WITH p AS (SELECT page_id, strlen(coalesce(html, ''))::BIGINT AS payload_bytes, sha256(coalesce(html, '')) AS payload_digest FROM pages),
f AS (SELECT *, min(page_id) OVER (PARTITION BY payload_digest) AS first FROM p)
SELECT page_id, payload_bytes, payload_digest, CASE WHEN payload_bytes >= 100 AND first < page_id THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN payload_bytes >= 100 AND first < page_id THEN first END AS refers_to FROM f
"""

OP1_SQL = r"""
WITH d AS (SELECT doc_id, coalesce(regexp_extract_all(text, '[^\x20\x09-\x0D]+'), []) AS ws FROM documents),
w AS (SELECT doc_id, i, md5(array_to_string(ws[i : i + 49], ' ')) AS piece FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 48)) AS i FROM d WHERE len(ws) >= 50)),
f AS (SELECT piece, min(doc_id) AS low FROM w GROUP BY piece HAVING min(doc_id) < max(doc_id)),
g AS (SELECT DISTINCT doc_id, unnest(range(i, i + 50)) AS i FROM w JOIN f USING (piece) WHERE doc_id > low),
s AS (SELECT doc_id, unnest(ws) AS word, unnest(range(1, len(ws) + 1)) AS i FROM d),
k AS (SELECT s.doc_id, count(*) AS n, string_agg(word, ' ' ORDER BY s.i) AS kept FROM s ANTI JOIN g ON s.doc_id = g.doc_id AND s.i = g.i GROUP BY s.doc_id)
SELECT d.doc_id, len(ws)::BIGINT AS n_words, len(ws) - coalesce(n, 0) AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256 FROM d LEFT JOIN k USING (doc_id)
"""

OP5_SQL = r"""
WITH RECURSIVE d AS (SELECT doc_id, coalesce(regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+'), []) AS ws FROM documents),
s AS (SELECT DISTINCT doc_id, CASE WHEN len(ws) = 1 THEN ws[1] ELSE ws[i] || ' ' || ws[i + 1] END AS shingle FROM (SELECT doc_id, ws, unnest(range(1, greatest(len(ws), 2))) AS i FROM d WHERE len(ws) > 0)),
n AS (SELECT doc_id, count(*) AS n, md5(string_agg(shingle, chr(10) ORDER BY shingle)) AS same FROM s GROUP BY doc_id),
c AS (SELECT *, min(doc_id) OVER (PARTITION BY same) AS class_id FROM n),
t AS (SELECT s.doc_id, shingle FROM s JOIN c ON c.doc_id = s.doc_id AND c.class_id = c.doc_id),
b AS (SELECT x.doc_id AS x, y.doc_id AS y, count(*) AS n_both FROM t x JOIN t y ON x.shingle = y.shingle AND x.doc_id < y.doc_id GROUP BY ALL),
l AS (SELECT x, y FROM b JOIN c u ON u.doc_id = x JOIN c v ON v.doc_id = y WHERE 100 * n_both >= 80 * (u.n + v.n - n_both)),
e AS (SELECT x AS a, y AS b FROM l UNION SELECT y, x FROM l UNION SELECT class_id, class_id FROM c),
r AS (SELECT a, b FROM e UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a),
m AS (SELECT a, min(b) AS least FROM r GROUP BY a)
SELECT d.doc_id, coalesce(c.n, 0)::BIGINT AS n_shingles, coalesce(class_id, d.doc_id) AS class_id, coalesce(least, d.doc_id) AS component_id, coalesce(least, d.doc_id) = d.doc_id AS kept
FROM d LEFT JOIN c ON c.doc_id = d.doc_id LEFT JOIN m ON m.a = class_id
"""

OP7_SQL = r"""
WITH d AS (SELECT doc_id, encode(coalesce(text, '')) AS raw FROM documents),
w AS (SELECT doc_id, i, md5(raw[i : i + 199]) AS piece FROM (SELECT doc_id, raw, unnest(range(1, octet_length(raw) - 198)) AS i FROM d WHERE octet_length(raw) >= 200)),
f AS (SELECT piece FROM w GROUP BY piece HAVING count(*) > 1),
h AS (SELECT doc_id, i, coalesce(i > lag(i) OVER o + 200, true) AS fresh FROM w SEMI JOIN f USING (piece) WINDOW o AS (PARTITION BY doc_id ORDER BY i)),
g AS (SELECT doc_id, i, sum(fresh::INT) OVER (PARTITION BY doc_id ORDER BY i ROWS UNBOUNDED PRECEDING) AS span FROM h),
p AS (SELECT doc_id, span, min(i) AS a, max(i) + 200 AS b FROM g GROUP BY ALL),
c AS (SELECT doc_id, count(*) AS n_spans, sum(b - a)::BIGINT AS n_removed FROM p GROUP BY doc_id),
q AS (SELECT doc_id, coalesce(lag(b) OVER (PARTITION BY doc_id ORDER BY a), 1) AS a, a AS b FROM p UNION ALL SELECT d.doc_id, coalesce(max(p.b), 1), octet_length(any_value(raw)) + 1 FROM d LEFT JOIN p USING (doc_id) GROUP BY d.doc_id),
k AS (SELECT doc_id, string_agg(CASE WHEN q.b > q.a THEN hex(raw[q.a : q.b - 1]) ELSE '' END, '' ORDER BY q.a, q.b) AS kept FROM q JOIN d USING (doc_id) GROUP BY doc_id)
SELECT doc_id, octet_length(raw)::BIGINT AS n_bytes, coalesce(n_removed, 0)::BIGINT AS n_removed, coalesce(n_spans, 0)::BIGINT AS n_spans, sha256(unhex(kept)) AS kept_sha256 FROM d LEFT JOIN c USING (doc_id) JOIN k USING (doc_id)
"""

QUERIES = {"op1_substrings": op1_substrings, "op2_tokens": op2_tokens, "op3_quality": op3_quality, "op4_warc": op4_warc, "op5_neardup": op5_neardup, "op6_rules": op6_rules, "op7_runindex": op7_runindex, "op8_lines": op8_lines, "op9_decontamination": op9_decontamination, "op10_mixing": op10_mixing}
ORACLES = {"op1_substrings": OP1_SQL, "op4_warc": OP4_SQL, "op5_neardup": OP5_SQL, "op7_runindex": OP7_SQL, "op8_lines": OP8_SQL, "op9_decontamination": OP9_SQL, "op10_mixing": OP10_SQL}
