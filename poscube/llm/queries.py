"""The registered query of each operator, with production parameters over its whole table, and the SQL of those that SQL can express."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontaminate, fingerprint, html_extract, jaccard_join, language_id, mixing, quality, secret_scan, token_files, url_filter
from .common import checkpoint_dir, crc_part, table


def op1_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Verdicts of all pages; a page's outcome is the quality label of the document of the same number."""
    outcomes = table(spark, sf_dir, "labels").select(F.col("doc_id").alias("page_id"), F.col("quality").alias("good"))
    return url_filter.judge_urls(table(spark, sf_dir, "pages"), outcomes).select("page_id", "host", "path", "rule", "verdict")


def op2_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_scan.digest(secret_scan.scan(table(spark, sf_dir, "documents")))


def op3_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op4_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprint.pairs_with_next(table(spark, sf_dir, "documents"))


def op5_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    machine = quality.train(docs, table(spark, sf_dir, "labels"))
    return quality.score(docs, machine).select("doc_id", (crc_part(F.col("doc_id")) == 2).alias("held_out"), "score", (F.col("score") >= quality.GOOD).cast("int").alias("predicted"))


def op6_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = language_id.identify(table(spark, sf_dir, "documents"))
    return found.select("doc_id", (crc_part(F.col("doc_id")) == 2).alias("held_out"), "lang_pred", "score")


def op7_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.allocation(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op8_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = f"{checkpoint_dir(spark)}/token-files-{uuid.uuid4().hex}"
    token_files.write_tokens(table(spark, sf_dir, "documents"), path)
    return token_files.read_tokens(spark, path, with_ids=False)


def op9_html_extract(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_extract.extract(table(spark, sf_dir, "pages"))


def op10_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.linked(table(spark, sf_dir, "documents"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (op1_url_filter, op2_secret_scan, op3_decontaminate, op4_fingerprint, op5_quality, op6_language_id, op7_mix_sources, op8_token_files, op9_html_extract, op10_jaccard_join)
}

_LOWER = "'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'"
_WORDS = rf"regexp_extract_all(translate(text, {_LOWER}), '[^\x20\x09-\x0D]+')"

_SQL_STRENGTH = """
    SELECT CASE WHEN g < 2 OR n IS NULL OR n = 0 THEN 1.0 WHEN p * (1 - p) <= 0 OR (n - nn / n) * p * (1 - p) <= (g - 1) * p * (1 - p) THEN 10000.0
        ELSE greatest(1.0, least(10000.0, CASE WHEN rho > 0 THEN (1 - rho) / rho ELSE 10000.0 END)) END AS strength
    FROM (SELECT *, CASE WHEN (n - nn / n) * p * (1 - p) > (g - 1) * p * (1 - p)
            THEN (kk - n * p * p - (g - 1) * p * (1 - p)) / ((n - nn / n) * p * (1 - p) - (g - 1) * p * (1 - p)) END AS rho
        FROM (SELECT sum(n)::DOUBLE AS n, sum(k)::DOUBLE AS k, sum(k)::DOUBLE / sum(n) AS p, sum(n * n)::DOUBLE AS nn, count(*)::DOUBLE AS g, sum(k::DOUBLE * k / n) AS kk FROM {groups} WHERE n > 0))
"""

_SQL_URLS = rf"""
WITH parts AS (
    SELECT page_id, translate(coalesce(regexp_extract(url, '://([^/?#]*)', 1), ''), {_LOWER}) AS host, coalesce(regexp_extract(url, '://[^/?#]*([^?#]*)', 1), '') AS path FROM pages),
outcomes AS (SELECT doc_id AS page_id, count(*) AS n, sum(quality) AS k FROM labels WHERE doc_id IS NOT NULL AND quality IS NOT NULL GROUP BY doc_id),
hosts0 AS (SELECT host, coalesce(sum(n), 0) AS n, coalesce(sum(k), 0) AS k FROM parts LEFT JOIN outcomes USING (page_id) GROUP BY host),
hosts1 AS (SELECT *, CASE WHEN regexp_matches(host, '^[0-9.:\[\]]*$') THEN host
    WHEN regexp_matches(host, '[^.]+\.({"|".join(s.replace(".", chr(92) + ".") for s in url_filter.TWO_LABEL_SUFFIXES)})$') THEN regexp_extract(host, '[^.]+\.[^.]+\.[^.]+$')
    WHEN regexp_matches(host, '[^.]+\.[^.]+$') THEN regexp_extract(host, '[^.]+\.[^.]+$') ELSE host END AS domain FROM hosts0),
hosts AS (SELECT *, CASE WHEN regexp_matches(domain, '^[0-9.:\[\]]*$') THEN '' ELSE regexp_replace(domain, '^[^.]*\.?', '') END AS suffix FROM hosts1),
domains AS (SELECT suffix, domain, sum(n) AS n, sum(k) AS k FROM hosts GROUP BY ALL),
suffixes AS (SELECT suffix, sum(n) AS n, sum(k) AS k FROM domains GROUP BY ALL),
s_host AS ({_SQL_STRENGTH.format(groups="hosts")}), s_domain AS ({_SQL_STRENGTH.format(groups="domains")}), s_suffix AS ({_SQL_STRENGTH.format(groups="suffixes")}),
base AS (SELECT (sum(k) + 1.0) / (sum(n) + 2.0) AS rate FROM suffixes),
rated AS (SELECT domain, (d.k + sd.strength * (s.k + ss.strength * base.rate) / (s.n + ss.strength)) / (d.n + sd.strength) AS rate
    FROM domains d JOIN suffixes s USING (suffix), s_domain sd, s_suffix ss, base),
judged AS (SELECT host, n, (k + strength * rate) / (n + strength) AS mean, n + strength AS size FROM hosts JOIN rated USING (domain), s_host),
verdicts AS (SELECT host, CASE WHEN mean + {url_filter.Z} * sqrt(mean * (1 - mean) / (size + 1)) < {url_filter.THRESHOLD} THEN 'block' ELSE 'allow' END AS verdict FROM judged),
ruled AS (SELECT *, CASE
    WHEN (host = 'example.net' OR ends_with(host, '.example.net')) AND starts_with(path, '/en/') THEN 'example.net/en/'
    WHEN (host = 'example.com' OR ends_with(host, '.example.com')) AND starts_with(path, '/de/') THEN 'example.com/de/'
    WHEN (host = 'org' OR ends_with(host, '.org')) AND starts_with(path, '/fr/') THEN 'org/fr/'
    WHEN (host = 'net' OR ends_with(host, '.net')) AND starts_with(path, '/') THEN 'net/' END AS rule FROM parts)
SELECT page_id, host, path, rule, CASE rule WHEN 'net/' THEN 'block' WHEN 'example.net/en/' THEN 'allow' WHEN 'example.com/de/' THEN 'block' WHEN 'org/fr/' THEN 'allow' ELSE verdict END AS verdict
FROM ruled JOIN verdicts USING (host)
"""

_LOOSE_WORDS = r"regexp_extract_all(lower(text), '[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+')"

_SQL_LEAKS = f"""
WITH dw AS (SELECT doc_id, {_LOOSE_WORDS} AS w FROM documents), iw AS (SELECT item_id, {_LOOSE_WORDS} AS w FROM benchmark),
ds AS (SELECT DISTINCT doc_id, unnest(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' '))) AS s FROM dw WHERE len(w) >= 5),
its AS (SELECT DISTINCT item_id, unnest(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' '))) AS s FROM iw WHERE len(w) >= 5),
sizes AS (SELECT item_id, count(*) AS n_item FROM its GROUP BY 1)
SELECT doc_id, item_id, n_item, count(*) AS n_common, count(*)::DOUBLE / n_item AS containment
FROM ds JOIN its USING (s) JOIN sizes USING (item_id) GROUP BY doc_id, item_id, n_item HAVING count(*) * 1000 >= 800 * n_item
"""

_SQL_MIX = rf"""
WITH sized AS (SELECT doc_id, source IS NULL AS no_source, coalesce(source, '') AS st, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS size, md5(coalesce(doc_id::VARCHAR, '')) AS rank FROM documents),
groups AS (SELECT no_source, st, sum(size)::BIGINT AS source_size FROM sized GROUP BY ALL),
weighted AS (SELECT *, ([3, 1, 2])[((row_number() OVER (ORDER BY no_source, st) - 1) % 3 + 1)::INT] AS weight, source_size * 2 AS cap FROM groups),
levels AS (SELECT *, ((sum(source_size) OVER ())::DOUBLE * 1.5::DOUBLE - coalesce((sum(cap) OVER before)::DOUBLE, 0)) / ((sum(weight) OVER ()) - coalesce(sum(weight) OVER before, 0))::DOUBLE AS level,
        row_number() OVER (ORDER BY cap::DOUBLE / weight, no_source, st) AS filled
    FROM weighted WINDOW before AS (ORDER BY cap::DOUBLE / weight, no_source, st ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
goals AS (SELECT *, coalesce(least(cap::DOUBLE, (arg_min(CASE WHEN level <= cap::DOUBLE / weight THEN level END, CASE WHEN level <= cap::DOUBLE / weight THEN filled END) OVER ()) * weight), cap::DOUBLE) AS target FROM levels),
done AS (SELECT sized.*, source_size, target, sum(size) OVER (PARTITION BY no_source, st ORDER BY rank, doc_id, size ROWS UNBOUNDED PRECEDING) AS done FROM sized JOIN goals USING (no_source, st)),
services AS (SELECT *, coalesce((done + pass * source_size)::DOUBLE / nullif(target, 0), pass + ('0x' || substr(rank, 1, 8))::BIGINT / 4294967296.0::DOUBLE) AS finish FROM done, (SELECT unnest([0, 1]) AS pass)),
timed AS (SELECT *, sum(size) OVER (ORDER BY finish, rank, pass, doc_id ROWS UNBOUNDED PRECEDING) AS upto FROM services WHERE size > 0),
ending AS (SELECT max(struct_pack(finish := finish, rank := rank, pass := pass)) AS e FROM timed WHERE upto <= (SELECT sum(target) FROM goals))
SELECT doc_id, size, source_size, target, (size * count(*) FILTER (finish < e.finish OR (finish = e.finish AND (rank < e.rank OR (rank = e.rank AND pass <= e.pass)))))::BIGINT AS taken
FROM services, ending GROUP BY doc_id, no_source, st, rank, size, done, source_size, target, e
"""

_SQL_COMPONENTS = f"""
WITH RECURSIVE dw AS (SELECT doc_id, {_WORDS} AS w FROM documents),
sh AS (SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= 5 THEN list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')) WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS s FROM dw),
sizes AS (SELECT doc_id, count(s) AS n FROM dw LEFT JOIN sh USING (doc_id) GROUP BY 1),
shared AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM sh a JOIN sh b USING (s) WHERE a.doc_id <> b.doc_id GROUP BY 1, 2),
links AS (SELECT x, y FROM shared JOIN sizes a ON a.doc_id = x JOIN sizes b ON b.doc_id = y WHERE 100 * c >= 80 * (a.n + b.n - c)),
reach(doc_id, to_id) AS (SELECT doc_id, doc_id FROM sizes UNION SELECT reach.doc_id, links.y FROM reach JOIN links ON links.x = reach.to_id)
SELECT doc_id, n AS n_shingles, (SELECT min(to_id) FROM reach r WHERE r.doc_id = s.doc_id) AS component_id FROM sizes s
"""

ORACLE_SQL: dict[str, str] = {"op10_jaccard_join": _SQL_COMPONENTS, "op1_url_filter": _SQL_URLS, "op3_decontaminate": _SQL_LEAKS, "op7_mix_sources": _SQL_MIX}
