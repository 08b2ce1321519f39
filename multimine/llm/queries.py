"""The corpus operators applied to their whole tables, as the entry module registers them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .decontaminate import contamination
from .linededup import dedupe_lines
from .lines import fit_lines, judge_lines
from .lmscore import score_texts
from .minhash import near_duplicates
from .packing import pack
from .perplexity import judge_perplexity
from .secretscan import find_secrets, fit_secrets
from .substring import digest, remove_repeats
from .warc import round_trip


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(_table(spark, sf_dir, "documents"))


def op2_kneser_ney(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge_perplexity(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels"))


def op3_hilbert_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(_table(spark, sf_dir, "documents"))


def op4_suffix_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = contamination(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))
    return out.select("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated")


def op5_substring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digest(remove_repeats(_table(spark, sf_dir, "documents")))


def op6_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return round_trip(_table(spark, sf_dir, "pages")).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op7_trie_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_texts(_table(spark, sf_dir, "documents"))


def op8_line_field(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    return judge_lines(docs, fit_lines(docs, _table(spark, sf_dir, "labels")))


def op9_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    return find_secrets(docs, fit_secrets(docs))


def op10_line_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = dedupe_lines(_table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_lines", "n_removed", F.sha2("text", 256).alias("kept_sha256"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_minhash": op1_minhash,
    "op2_kneser_ney": op2_kneser_ney,
    "op3_hilbert_packing": op3_hilbert_packing,
    "op4_suffix_search": op4_suffix_search,
    "op5_substring": op5_substring,
    "op6_warc": op6_warc,
    "op7_trie_scores": op7_trie_scores,
    "op8_line_field": op8_line_field,
    "op9_secrets": op9_secrets,
    "op10_line_windows": op10_line_windows,
}

_LINE_WINDOWS_SQL = """
WITH l AS (SELECT doc_id, text, string_split(text, chr(10)) AS ls FROM documents),
w AS (SELECT doc_id, pos, ls[pos + 1] AS a, ls[pos + 2] AS b, ls[pos + 3] AS c FROM (SELECT doc_id, ls, unnest(range(0, len(ls) - 2)) AS pos FROM l WHERE len(ls) >= 3)),
r AS (SELECT doc_id, pos, row_number() OVER (PARTITION BY a, b, c ORDER BY doc_id, pos) AS rn FROM w),
gone AS (SELECT DISTINCT doc_id, unnest([pos, pos + 1, pos + 2]) AS i FROM r WHERE rn > 1),
each AS (SELECT doc_id, unnest(ls) AS line, unnest(range(0, len(ls))) AS i FROM l),
kept AS (SELECT e.doc_id, string_agg(e.line, chr(10) ORDER BY e.i) AS t FROM each e ANTI JOIN gone g ON e.doc_id = g.doc_id AND e.i = g.i GROUP BY e.doc_id),
n AS (SELECT doc_id, count(*) AS n FROM gone GROUP BY doc_id)
SELECT l.doc_id, coalesce(len(l.ls), 0)::BIGINT AS n_lines, coalesce(n.n, 0)::BIGINT AS n_removed,
       CASE WHEN l.text IS NOT NULL THEN sha256(coalesce(kept.t, '')) END AS kept_sha256
FROM l LEFT JOIN n ON l.doc_id = n.doc_id LEFT JOIN kept ON l.doc_id = kept.doc_id
"""

_FOLDED = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

_MINHASH_SQL = rf"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all({_FOLDED}, '[^\x20\x09-\x0D]+') AS ws FROM documents),
s AS MATERIALIZED (SELECT DISTINCT doc_id, k FROM (
  SELECT doc_id, array_to_string(ws[i + 1:i + 5], ' ') AS k FROM (SELECT doc_id, ws, unnest(range(0, len(ws) - 4)) AS i FROM w WHERE len(ws) >= 5)
  UNION ALL SELECT doc_id, array_to_string(ws, ' ') AS k FROM w WHERE len(ws) BETWEEN 1 AND 4)),
n AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS shared FROM s a JOIN s b ON a.k = b.k AND a.doc_id < b.doc_id GROUP BY ALL),
e AS MATERIALIZED (SELECT x, y FROM p JOIN n a ON a.doc_id = x JOIN n b ON b.doc_id = y WHERE 100 * shared >= 75 * (a.n + b.n - shared)),
l AS MATERIALIZED (SELECT x, y FROM e UNION ALL SELECT y, x FROM e),
r(doc_id, far) AS (SELECT x, y FROM l UNION SELECT r.doc_id, l.y FROM r JOIN l ON l.x = r.far),
c AS (SELECT doc_id, min(far) AS far FROM r GROUP BY doc_id)
SELECT w.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, least(w.doc_id, coalesce(c.far, w.doc_id)) AS component_id, w.doc_id <= coalesce(c.far, w.doc_id) AS kept
FROM w LEFT JOIN n ON n.doc_id = w.doc_id LEFT JOIN c ON c.doc_id = w.doc_id
"""

_CONTAMINATION_SQL = rf"""
WITH d AS (SELECT doc_id, regexp_extract_all({_FOLDED}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS ws FROM documents),
b AS (SELECT item_id, regexp_extract_all({_FOLDED}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS ws FROM benchmark),
t AS MATERIALIZED (SELECT DISTINCT item_id, m, array_to_string(ws[i + 1:i + m], ' ') AS k FROM (SELECT item_id, ws, least(10, len(ws)) AS m, unnest(range(0, len(ws) - least(10, len(ws)) + 1)) AS i FROM b WHERE len(ws) > 0)),
x AS (SELECT doc_id, m, i, array_to_string(ws[i + 1:i + m], ' ') AS k FROM (SELECT doc_id, ws, m, unnest(range(0, len(ws) - m + 1)) AS i FROM d, (SELECT DISTINCT m FROM t) WHERE len(ws) >= m)),
h AS MATERIALIZED (SELECT doc_id, x.m, i, item_id FROM x JOIN t ON x.m = t.m AND x.k = t.k),
n AS (SELECT doc_id, count(*) AS n FROM (SELECT DISTINCT doc_id, unnest(range(i, i + m)) AS p FROM h) GROUP BY doc_id),
f AS (SELECT doc_id, count(*) AS n, string_agg(item_id::VARCHAR, ',' ORDER BY item_id::VARCHAR) AS items FROM (SELECT DISTINCT doc_id, item_id FROM h WHERE item_id IS NOT NULL) GROUP BY doc_id)
SELECT d.doc_id, len(ws)::BIGINT AS n_words, coalesce(n.n, 0)::BIGINT AS n_hit, coalesce(f.n, 0)::BIGINT AS n_items, sha256(coalesce(f.items, '')) AS items_sha256, n.n IS NOT NULL AS contaminated
FROM d LEFT JOIN n ON n.doc_id = d.doc_id LEFT JOIN f ON f.doc_id = d.doc_id
"""

_SUBSTRING_SQL = r"""
WITH w AS MATERIALIZED (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents),
x AS MATERIALIZED (SELECT doc_id, i, md5(array_to_string(ws[i + 1:i + 35], ' ')) AS k FROM (SELECT doc_id, ws, unnest(range(0, len(ws) - 34)) AS i FROM w WHERE len(ws) >= 35)),
gone AS MATERIALIZED (SELECT DISTINCT doc_id, unnest(range(i, i + 35)) AS p FROM x WHERE k IN (SELECT k FROM x GROUP BY k HAVING count(*) > 1)),
each AS (SELECT doc_id, unnest(ws) AS word, unnest(range(0, len(ws))) AS p FROM w),
kept AS (SELECT e.doc_id, string_agg(e.word, ' ' ORDER BY e.p) AS t FROM each e ANTI JOIN gone g ON e.doc_id = g.doc_id AND e.p = g.p GROUP BY e.doc_id),
n AS (SELECT doc_id, count(*) AS n FROM gone GROUP BY doc_id)
SELECT w.doc_id, len(ws)::BIGINT AS n_words, coalesce(n.n, 0)::BIGINT AS n_removed, sha256(coalesce(kept.t, '')) AS kept_sha256
FROM w LEFT JOIN n ON n.doc_id = w.doc_id LEFT JOIN kept ON kept.doc_id = w.doc_id
"""

#: The other operators train models, tokenize or write files: tests hold them against brute force.
ORACLES: dict[str, str] = {
    "op1_minhash": _MINHASH_SQL,
    "op4_suffix_search": _CONTAMINATION_SQL,
    "op5_substring": _SUBSTRING_SQL,
    "op10_line_windows": _LINE_WINDOWS_SQL,
}
