"""Registered queries of this subpackage and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from graphsketch import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsketch.llm import cap_filters, licenses, line_dedup, mixing, packing, quality_model, quality_rules, simhash, toxicity, warc
from graphsketch.llm.common import table


def op1_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.delete_repeats(table(spark, sf_dir, "documents").select("doc_id", "text"))


def op2_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", simhash.hex_code(F.col("code")).alias("fingerprint"), "component_id")


def op3_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    pieces = packing.pack(table(spark, sf_dir, "documents").select("doc_id", "text"), _tokenizer_assets.path("byte_bpe_50k.json"))
    return pieces.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")


def op4_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_model.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op5_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = quality_rules.apply_rules(table(spark, sf_dir, "documents").select("doc_id", "text"), texts=False)
    measures = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept"]
    return judged.select("doc_id", *[F.col(f"quality.{m}").alias(m) for m in measures], F.col("quality.kept_words").alias("kept_words"), F.col("quality.removed_lines").alias("removed_lines"))


def op6_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.round_trip(table(spark, sf_dir, "pages")).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op8_embedding_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cap_filters.near_duplicates(table(spark, sf_dir, "embeddings"))


def op9_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op10_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = licenses.license_scan(licenses.document_paths(table(spark, sf_dir, "documents")), texts=False)
    return found.select("doc_id", "path", "own_license", F.round("cosine", 6).alias("cosine"), "passage", "license", "license_from")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_line_dedup": op1_line_dedup,
    "op2_simhash_near_dedup": op2_simhash_near_dedup,
    "op3_packing": op3_packing,
    "op4_quality_classifier": op4_quality_classifier,
    "op5_quality_rules": op5_quality_rules,
    "op6_warc": op6_warc,
    "op7_toxicity": op7_toxicity,
    "op8_embedding_near_dedup": op8_embedding_near_dedup,
    "op9_mixing": op9_mixing,
    "op10_license_scan": op10_license_scan,
}

_WORD = r"[^\x20\x09-\x0D]+"
_NOTICES = "cookies?|javascript|terms of (?:use|service)|privacy policy|all rights reserved|sign (?:in|up)|log ?in|subscribe|newsletter|click here|read more|share this|powered by|skip to content"

#: Base measures by windows over word positions, verdicts by the rules per line.
_OP5 = rf"""
WITH w AS (SELECT doc_id, text, regexp_extract_all(coalesce(text, ''), '{_WORD}') AS words, string_split(coalesce(text, ''), chr(10)) AS lines FROM documents),
pos AS (SELECT doc_id, unnest(range(1, len(words) - 3)) AS i, words FROM w WHERE len(words) >= 5),
runs AS (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, words[i], words[i + 1], words[i + 2], words[i + 3], words[i + 4]) AS n FROM pos),
cover AS (SELECT doc_id, count(DISTINCT i + k) AS n_repeat_words FROM runs, range(5) t(k) WHERE n > 1 GROUP BY doc_id),
ls AS (SELECT doc_id, unnest(lines) AS line, unnest(range(len(lines))) AS line_no FROM w),
lw AS (SELECT doc_id, line, len(regexp_extract_all(line, '{_WORD}')) AS k, row_number() OVER (PARTITION BY doc_id, line ORDER BY line_no) AS seen,
  len(regexp_extract_all(line, '[#*$%&|<>]')) AS symbols, len(regexp_extract_all(line, '!!')) AS shouts, len(regexp_extract_all(line, '\s[|>»·•/]\s')) AS bars FROM ls),
lv AS (SELECT doc_id, k, seen, (symbols > 0.2 * k AND NOT contains(line, '|')) OR shouts > 0.2 * k OR (bars >= 2 AND k - bars <= 4 * (bars + 1))
  OR (k <= 12 AND regexp_matches(line, '(?i)\b(?:{_NOTICES})\b')) OR (k <= 2 AND NOT regexp_matches(rtrim(line), '[.!?…:;"'')»”’。！？]$')) AS fails FROM lw WHERE k > 0),
dl AS (SELECT doc_id, count(*) FILTER (seen > 1) AS n_dup_lines, sum(k) FILTER (NOT fails) AS kept_words, count(*) FILTER (fails) AS removed_lines FROM lv GROUP BY doc_id),
b AS (SELECT w.doc_id, len(words) AS n_words, coalesce(list_sum(list_transform(words, lambda x: length(x))), 0) AS word_chars, len(regexp_extract_all(coalesce(text, ''), '[#*$%&|<>]')) AS n_symbols,
  coalesce(dl.n_dup_lines, 0) AS n_dup_lines, coalesce(c.n_repeat_words, 0) AS n_repeat_words, coalesce(dl.kept_words, 0) AS kept_words, coalesce(dl.removed_lines, 0) AS removed_lines
  FROM w LEFT JOIN cover c ON c.doc_id = w.doc_id LEFT JOIN dl ON dl.doc_id = w.doc_id),
v AS (SELECT *, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed FROM b)
SELECT doc_id, CAST(n_words AS BIGINT) AS n_words, CAST(word_chars AS BIGINT) AS word_chars, CAST(n_symbols AS BIGINT) AS n_symbols, CAST(n_dup_lines AS BIGINT) AS n_dup_lines, CAST(n_repeat_words AS BIGINT) AS n_repeat_words,
  base_failed, NOT base_failed AND kept_words >= 0.5 * n_words AS kept, CAST(kept_words AS BIGINT) AS kept_words, CAST(removed_lines AS BIGINT) AS removed_lines FROM v
"""

#: All pairs of vectors, then reachability.
_OP8 = """
WITH RECURSIVE x AS (SELECT vec_id, list_transform(embedding, lambda c: c::DOUBLE) AS e FROM embeddings), u AS (SELECT vec_id, e, sqrt(list_dot_product(e, e)) AS n FROM x),
l AS (SELECT a.vec_id AS u, b.vec_id AS v FROM u a JOIN u b ON a.vec_id <> b.vec_id AND list_dot_product(a.e, b.e) / (a.n * b.n) >= 0.9),
r AS (SELECT vec_id AS root, vec_id AS v FROM u UNION SELECT r.root, l.v FROM r JOIN l ON r.v = l.u), c AS (SELECT v, min(root) AS component_id FROM r GROUP BY v)
SELECT u.vec_id, (SELECT count(*) FROM l WHERE l.u = u.vec_id) AS n_links, c.component_id, u.vec_id = c.component_id AS kept FROM u JOIN c ON c.v = u.vec_id
"""

#: Targets by the level that no capped source stays above; blocks by ranked quotients, first to sources, then to shards.
_OP9 = rf"""
WITH d AS (SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '{_WORD}')) AS BIGINT) AS size, md5('0:' || coalesce(CAST(doc_id AS VARCHAR), '')) AS turn FROM documents),
n AS (SELECT greatest(1, CAST(ceil(count(*) / 1024.0) AS BIGINT)) AS shards FROM d),
p AS (SELECT d.*, CAST('0x' || substr(turn, 1, 13) AS BIGINT) % shards AS shard FROM d, n),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM p GROUP BY source),
w AS (SELECT *, 3 * source_size AS cap, (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1 AS weight FROM s),
o AS (SELECT *, cap / weight AS per, sum(source_size) OVER () AS total, sum(weight) OVER (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS open_weight, sum(cap) OVER (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) - cap AS filled FROM w),
g AS (SELECT *, (total - filled)::DOUBLE / open_weight AS level FROM o),
t AS (SELECT source, source_size, total, least(cap::DOUBLE, (SELECT arg_min(level, per) FROM g WHERE level * weight <= cap) * weight) AS target FROM g),
q AS (SELECT source, row_number() OVER (ORDER BY target / (2 * k + 1) DESC, source NULLS LAST) AS r, round(total / 64.0) AS seats FROM t, (SELECT unnest(range((SELECT CAST(total / 64 + 1 AS BIGINT) FROM t LIMIT 1))) AS k) WHERE k <= target / 64 + 2),
b AS (SELECT t.source, t.source_size, t.target, (SELECT count(*) FROM q WHERE q.source IS NOT DISTINCT FROM t.source AND r <= seats) AS blocks FROM t),
cell AS (SELECT source, shard, sum(size)::BIGINT AS size FROM p GROUP BY ALL),
e AS (SELECT c.source, c.shard, row_number() OVER (PARTITION BY c.source ORDER BY c.size / (2 * k + 1) DESC, c.shard) AS r, b.blocks FROM cell c JOIN b ON b.source IS NOT DISTINCT FROM c.source, (SELECT unnest(range((SELECT max(blocks) + 1 FROM b))) AS k) WHERE k <= b.blocks),
owed AS (SELECT c.source, c.shard, c.size AS cell_size, b.source_size, b.target, CASE WHEN b.blocks > 0 THEN 64 * (SELECT count(*) FROM e WHERE e.source IS NOT DISTINCT FROM c.source AND e.shard = c.shard AND r <= e.blocks) WHEN row_number() OVER (PARTITION BY c.source ORDER BY c.size DESC, c.shard) = 1 THEN CAST(round(b.target) AS BIGINT) ELSE 0 END AS owed FROM cell c JOIN b ON b.source IS NOT DISTINCT FROM c.source),
z AS (SELECT p.doc_id, p.size, o.*, CASE WHEN cell_size > 0 THEN owed // cell_size ELSE 0 END AS rounds, sum(p.size) OVER (PARTITION BY p.source, p.shard ORDER BY turn, p.size ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) - p.size AS before FROM p JOIN owed o ON o.source IS NOT DISTINCT FROM p.source AND o.shard = p.shard)
SELECT doc_id, size, source_size, target, CAST(least(3 * size, rounds * size + greatest(0, least(size, owed - rounds * cell_size - before))) AS BIGINT) AS taken FROM z
"""



def _license_sql() -> str:
    """Every passage against every template, without any gate; then the longest directory above that has a license file."""
    idf, names, vectors, _ = licenses._index()
    weights = ", ".join(f"({i}, '{names[i]}', '{t.decode()}', {w!r}::DOUBLE)" for i, v in enumerate(vectors) for t, w in v.items())
    spread = ", ".join(f"('{t.decode()}', {w!r}::DOUBLE)" for t, w in idf.items())
    top = "concat_ws('/', coalesce(source, 'unknown'), coalesce(lang, 'any'))"
    outer, inner, name = "coalesce(CAST(doc_id // 1024 AS VARCHAR), 'none')", "coalesce(CAST(doc_id // 64 AS VARCHAR), 'none')", "coalesce(CAST(doc_id AS VARCHAR), 'none')"
    return rf"""
WITH template(i, license, term, w) AS (VALUES {weights}), spread(term, idf) AS (VALUES {spread}),
d AS (SELECT doc_id, text, {top} AS top, {outer} AS outer_shelf, {inner} AS inner_shelf, {name} AS name, coalesce(length(text) <= {licenses.LICENSE_FILE_CHARS} AND regexp_matches(string_split(text, chr(10))[-1], '(?i)licen[sc]e'), false) AS stated FROM documents),
files AS (SELECT doc_id, coalesce(text, '') AS text, stated, CASE WHEN NOT stated THEN concat_ws('/', top, outer_shelf, inner_shelf) WHEN doc_id % 3 = 0 THEN top WHEN doc_id % 3 = 1 THEN concat_ws('/', top, outer_shelf) ELSE concat_ws('/', top, outer_shelf, inner_shelf) END AS dir,
  CASE WHEN stated THEN 'LICENSE-' || name || '.txt' ELSE name || '.txt' END AS file FROM d),
ls AS (SELECT doc_id, unnest(string_split(text, chr(10))) AS line, unnest(range(len(string_split(text, chr(10))))) AS n FROM files),
lw AS (SELECT *, regexp_matches(line, '{_WORD}') AS full_line FROM ls),
runs AS (SELECT *, sum(CASE WHEN full_line THEN 0 ELSE 1 END) OVER (PARTITION BY doc_id ORDER BY n) AS run FROM lw),
blocks AS (SELECT *, (row_number() OVER (PARTITION BY doc_id, run ORDER BY n) - 1) // {licenses.BLOCK_LINES} AS block FROM runs WHERE full_line),
cut AS (SELECT doc_id, string_split(regexp_replace(line, '([.!?])[ 	-]+([A-Z])', '' || chr(1) || '', 'g'), chr(1)) AS parts FROM lw WHERE full_line),
p AS (SELECT doc_id, line AS p FROM lw WHERE full_line UNION SELECT doc_id, unnest(parts) FROM cut WHERE len(parts) > 1 UNION SELECT doc_id, string_agg(line, chr(10) ORDER BY n) FROM blocks GROUP BY doc_id, run, block HAVING count(*) > 1 UNION SELECT doc_id, text FROM files WHERE stated),
w AS (SELECT doc_id, p, unnest(regexp_extract_all(translate(p, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[a-z]+|[0-9]+(?:\.[0-9]+)*')) AS term FROM p),
tf AS (SELECT doc_id, p, term, 1 + ln(count(*)) AS tf FROM w GROUP BY ALL),
raw AS (SELECT tf.doc_id, tf.p, tf.term, tf * coalesce(idf, {max(idf.values())!r}) AS x FROM tf LEFT JOIN spread ON tf.term = spread.term),
norm AS (SELECT doc_id, p, sqrt(sum(x * x)) AS norm FROM raw GROUP BY ALL HAVING count(*) >= {licenses.LEAST_TERMS}),
cosines AS (SELECT raw.doc_id, raw.p, i, min(license) AS license, sum(x * w) / min(norm) AS cosine FROM raw JOIN template ON raw.term = template.term JOIN norm ON norm.doc_id = raw.doc_id AND norm.p = raw.p GROUP BY raw.doc_id, raw.p, i),
own AS (SELECT doc_id, license, least(cosine, 1.0) AS cosine, p FROM cosines WHERE cosine >= {licenses.LEAST_COSINE} QUALIFY row_number() OVER (PARTITION BY doc_id ORDER BY round(cosine, 9) DESC, octet_length(encode(p)), p, i) = 1),
f AS (SELECT files.doc_id, dir, dir || '/' || file AS path, stated, own.license AS own_license, round(cosine, 6) AS cosine, p AS passage FROM files LEFT JOIN own ON own.doc_id = files.doc_id),
said AS (SELECT dir, min(path) AS path, arg_min(own_license, path) AS license FROM f WHERE stated AND own_license IS NOT NULL GROUP BY dir),
near AS (SELECT f.doc_id, arg_max(said.license, length(said.dir)) AS license, arg_max(said.path, length(said.dir)) AS path FROM f JOIN said ON f.dir = said.dir OR starts_with(f.dir, said.dir || '/') WHERE f.own_license IS NULL GROUP BY f.doc_id)
SELECT f.doc_id, f.path, f.own_license, f.cosine, f.passage, coalesce(f.own_license, near.license) AS license, CASE WHEN f.own_license IS NOT NULL THEN f.path ELSE near.path END AS license_from FROM f LEFT JOIN near ON near.doc_id = f.doc_id
"""


#: DuckDB SQL for queries that SQL can express.
ORACLE_SQL: dict[str, str] = {
    "op5_quality_rules": _OP5,
    "op8_embedding_near_dedup": _OP8,
    "op9_mixing": _OP9,
    "op10_license_scan": _license_sql(),
    "op6_warc": """
WITH p AS (SELECT page_id, octet_length(encode(coalesce(html, ''))) AS payload_bytes, sha256(coalesce(html, '')) AS payload_digest FROM pages),
f AS (SELECT payload_digest, min(page_id) AS first_id FROM p WHERE payload_bytes >= 100 GROUP BY payload_digest)
SELECT p.page_id, CAST(p.payload_bytes AS BIGINT) AS payload_bytes, p.payload_digest,
  CASE WHEN f.first_id IS NOT NULL AND f.first_id <> p.page_id THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN f.first_id IS NOT NULL AND f.first_id <> p.page_id THEN f.first_id END AS refers_to
FROM p LEFT JOIN f ON p.payload_digest = f.payload_digest AND p.payload_bytes >= 100
""",
}
