"""The queries of the corpus operators, and SQL for those that SQL can express."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import ann, decontam, htmltext, lines, lpf, mixing, quality, secretscan, shards, simhash
from .common import read

CUT = 0.3
SHARDS = [f"shard-{i:03d}" for i in range(64)]
SLOTS = 65537
BLOCK = 32
#: Least words of a sentence that counts as a unit of its own; lines count however short.
SENTENCE_WORDS = 8


def held_out():
    """Rows whose labels are not learnt from: crc32 of the id as text is divisible by 5."""
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0, F.lit(False))


def op1_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    model = quality.train(docs, read(spark, sf_dir, "labels"), usable=~held_out(), cut=CUT)
    return quality.score(docs.select("doc_id", "text"), model).select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= CUT).cast("int").alias("predicted"))


def op2_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = secretscan.scan(read(spark, sf_dir, "documents").select("doc_id", "text"))
    def of_kind(kind: str):
        return F.filter("spans", lambda s: s["kind"] == kind)

    counts = [F.size(of_kind(k)).cast("long").alias(f"n_{k}") for k in secretscan.BASE_KINDS]
    base = F.filter("spans", lambda s: s["kind"].isin(*secretscan.BASE_KINDS))
    return found.select("doc_id", *counts, F.sha2(secretscan.spans_text(base), 256).alias("base_sha256"), secretscan.spans_text(F.col("spans")).alias("spans"))


def op3_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decontam.scan(read(spark, sf_dir, "documents").select("doc_id", "text"), read(spark, sf_dir, "benchmark"))
    items = F.col("found.items")
    return found.select(
        "doc_id", "found.n_words", "found.n_hit", F.size(items).cast("long").alias("n_items"), F.sha2(F.array_join(items, ","), 256).alias("items_sha256"), decontam.is_contaminated().alias("contaminated")
    )


def op4_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.groups(read(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op5_lpf_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lpf.summary(read(spark, sf_dir, "documents").select("doc_id", "text"))


def op6_multiprobe_ann(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ann.nearest(read(spark, sf_dir, "embeddings"), F.col("id") % 50 == 0)


def op7_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return htmltext.main_text(read(spark, sf_dir, "pages"))


def op8_shard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shards.assign(read(spark, sf_dir, "documents").select("doc_id"), F.col("doc_id"), SHARDS, SLOTS)


def op9_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(read(spark, sf_dir, "documents"), BLOCK).select("doc_id", "size", "source_size", "target", "taken", F.coalesce("first_slot", F.lit(-1).cast("long")).alias("first_slot"), "n_blocks")


def op10_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """n_removed: code points that go; units_removed and spans: the lines and sentences that go, outermost ones only."""
    found = lines.dedup(read(spark, sf_dir, "documents").select("doc_id", "text"), sentence_words=SENTENCE_WORDS)
    length = F.aggregate("removed", F.lit(0).cast("long"), lambda n, r: n + r["stop"] - r["start"])
    spans = F.array_join(F.transform("removed", lambda r: F.concat_ws(":", r["start"], r["stop"])), ",")
    return found.select("doc_id", length.alias("n_removed"), F.size("removed").cast("long").alias("units_removed"), spans.alias("spans"), F.sha2(F.coalesce("kept", F.lit("")), 256).alias("kept_sha256"))


QUERIES = {f.__name__: f for f in (op1_quality, op2_secret_scan, op3_decontaminate, op4_simhash, op5_lpf_dedup, op6_multiprobe_ann, op7_html_text, op8_shard, op9_mix, op10_line_dedup)}

LOWER = "translate({0}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"


def _secret_sql() -> str:
    parts = []
    for i, r in enumerate(secretscan.RULES):
        pattern = r.pattern.replace("'", "''")
        parts.append(f"SELECT rid, text, {i} AS k, '{r.kind}' AS kind, {r.least} AS least, regexp_extract_all(text, '{pattern}', 0) AS m, regexp_extract_all(text, '{pattern}', {r.group}) AS c, string_split_regex(text, '{pattern}') AS g FROM docs")
    counts = ", ".join(f"count(*) FILTER (kind = '{k}') AS n_{k}" for k in secretscan.BASE_KINDS)
    return f"""
WITH docs AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS text FROM documents),
matched AS ({" UNION ALL ".join(parts)}),
numbered AS (SELECT *, unnest(range(1, len(m) + 1)) AS i FROM matched WHERE len(m) > 0),
placed AS (
  SELECT rid, k, kind, least, length(c[i]) AS clen, length(m[i]) AS mlen,
    list_sum(list_transform(g[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(m[1:i-1], lambda x: length(x))), 0) AS pos
  FROM numbered),
spans AS (SELECT rid, k, kind, pos, kind || ':' || pos::BIGINT || ':' || (pos + mlen)::BIGINT AS span FROM placed WHERE clen >= least),
joined AS (
  SELECT rid, {counts},
    string_agg(span, ',' ORDER BY pos, k) FILTER (kind IN ('assign', 'access', 'hex')) AS base, string_agg(span, ',' ORDER BY pos, k) AS spans
  FROM spans GROUP BY rid)
SELECT doc_id, {", ".join(f"coalesce(n_{k}, 0) AS n_{k}" for k in secretscan.BASE_KINDS)}, sha256(coalesce(base, '')) AS base_sha256, coalesce(spans, '') AS spans
FROM docs LEFT JOIN joined USING (rid)"""


_WORDS = "regexp_extract_all(" + LOWER.format("coalesce(text, '')") + r", '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"

_DECONTAM_SQL = f"""
WITH docs AS (SELECT row_number() OVER () AS rid, doc_id, {_WORDS} AS w FROM documents),
items AS (SELECT item_id::VARCHAR AS item_id, {_WORDS} AS w FROM benchmark),
windows AS (
  SELECT DISTINCT item_id, size, array_to_string(w[i:i + size - 1], ' ') AS v
  FROM (SELECT *, unnest(range(1, len(w) - size + 2)) AS i FROM (SELECT *, least(13, len(w)) AS size FROM items WHERE len(w) > 0))),
starts AS (
  SELECT rid, i, size, array_to_string(w[i:i + size - 1], ' ') AS v
  FROM (SELECT rid, w, size, unnest(range(1, len(w) - size + 2)) AS i FROM docs, (SELECT DISTINCT size FROM windows) WHERE len(w) >= size)),
found AS (SELECT rid, i, starts.size, item_id FROM starts JOIN windows ON starts.v = windows.v AND starts.size = windows.size),
hits AS (SELECT rid, count(DISTINCT pos) AS n_hit FROM (SELECT rid, unnest(range(i, i + size)) AS pos FROM found) GROUP BY rid),
named AS (SELECT rid, count(*) AS n_items, string_agg(item_id, ',' ORDER BY item_id) AS ids FROM (SELECT DISTINCT rid, item_id FROM found WHERE item_id IS NOT NULL) GROUP BY rid)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(ids, '')) AS items_sha256,
  coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated
FROM docs LEFT JOIN hits USING (rid) LEFT JOIN named USING (rid)"""

_MIX_SQL = r"""
WITH docs AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size, md5('0:' || coalesce(doc_id::VARCHAR, 'null')) AS key FROM documents),
sources AS (
  SELECT source, sum(size)::BIGINT AS source_size, ((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1)::DOUBLE AS weight FROM docs GROUP BY source),
needs AS (SELECT *, 3.0::DOUBLE * source_size AS cap, 3.0::DOUBLE * source_size / weight AS need, sum(source_size) OVER () AS total, sum(weight) OVER () AS weight_all FROM sources),
levels AS (
  SELECT *, (total - coalesce(sum(cap) OVER b, 0)) / (weight_all - coalesce(sum(weight) OVER b, 0)) AS level
  FROM needs WINDOW b AS (ORDER BY need, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
free AS (SELECT arg_min(level, need) AS level FROM levels WHERE need > level),
targets AS (
  SELECT source, source_size, CASE WHEN need <= levels.level THEN cap ELSE free.level * weight END AS target FROM levels, free),
quotas AS (SELECT *, least(round(target)::BIGINT, 3 * source_size) AS quota FROM targets),
spans AS (SELECT source, quota, (sum(quota) OVER (ORDER BY source NULLS LAST))::BIGINT - quota AS lo, (sum(quota) OVER (ORDER BY source NULLS LAST))::BIGINT AS hi FROM quotas WHERE quota > 0),
whole AS (SELECT max(hi) AS total FROM spans),
points AS (SELECT i AS slot, floor(((i % {ring}) * {step} % {ring})::DOUBLE * (SELECT total FROM whole)::DOUBLE / {ring}::DOUBLE)::BIGINT AS spot FROM range((SELECT ((total + {block} - 1) // {block})::BIGINT FROM whole)) AS r(i)),
slots AS (SELECT slot, source, row_number() OVER (PARTITION BY source ORDER BY slot) - 1 AS block_no FROM points JOIN spans ON spot >= lo AND spot < hi),
placed AS (
  SELECT docs.*, source_size, target, quota, sum(size) OVER (PARTITION BY docs.source ORDER BY key, doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)::BIGINT - size AS start
  FROM docs JOIN quotas ON docs.source IS NOT DISTINCT FROM quotas.source),
passes AS (SELECT doc_id, source, start, size, p * source_size + start AS a, p * source_size + start + size AS b FROM placed, range(3) AS r(p) WHERE size > 0 AND quota > 0),
used AS (
  SELECT doc_id, passes.source, start, sum(least(b, (block_no + 1) * {block}) - greatest(a, block_no * {block}))::BIGINT AS taken, min(slot) AS first_slot, count(*) AS n_blocks
  FROM passes JOIN slots ON passes.source IS NOT DISTINCT FROM slots.source AND block_no >= a // {block} AND block_no <= (b - 1) // {block} GROUP BY ALL)
SELECT p.doc_id, p.size, p.source_size, p.target, coalesce(u.taken, 0) AS taken, coalesce(u.first_slot, -1) AS first_slot, coalesce(u.n_blocks, 0) AS n_blocks
FROM placed p LEFT JOIN used u ON p.source IS NOT DISTINCT FROM u.source AND p.start = u.start AND p.size > 0 AND p.doc_id IS NOT DISTINCT FROM u.doc_id""".format(ring=mixing.RING, step=mixing.STEP, block=BLOCK)

_NORMAL = r"trim(regexp_replace({0}, '[\x20\x09-\x0D]+', ' ', 'g'), ' ')"
_LINES_SQL = rf"""
WITH docs AS (SELECT row_number() OVER () AS rid, doc_id, text, CASE WHEN text IS NULL THEN [] ELSE string_split(text, chr(10)) END AS parts FROM documents),
cut AS (SELECT rid, doc_id, i AS line_no, parts[i] AS part, list_sum(list_transform(parts[1:i], lambda x: length(x) + 1))::BIGINT - 1 - length(parts[i]) AS start
  FROM (SELECT *, unnest(range(1, len(parts) + 1)) AS i FROM docs)),
clean AS (SELECT *, {_NORMAL.format(LOWER.format("part"))} AS c, string_split(regexp_replace(part, '([.!?]+)\x20', '\1' || chr(10) || ' ', 'g'), chr(10)) AS pieces FROM cut),
pieces AS (SELECT rid, doc_id, line_no, k, c AS whole, pieces[k] AS piece, start + coalesce(list_sum(list_transform(pieces[1:k-1], lambda x: length(x))), 0)::BIGINT AS start
  FROM (SELECT *, unnest(range(1, len(pieces) + 1)) AS k FROM clean)),
told AS (SELECT *, {_NORMAL.format(LOWER.format("piece"))} AS c FROM pieces),
units AS (
  SELECT rid, doc_id, line_no, 0 AS k, start, start + length(part) AS stop, c FROM clean WHERE c <> ''
  UNION ALL SELECT rid, doc_id, line_no, k, start, start + length(piece), c FROM told WHERE c <> whole AND length(c) - length(replace(c, ' ', '')) + 1 >= {SENTENCE_WORDS}),
later AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY c ORDER BY doc_id, start, stop DESC) AS no FROM units) WHERE no > 1),
lines_gone AS (SELECT rid, line_no FROM later WHERE k = 0),
outermost AS (SELECT * FROM later l WHERE k = 0 OR NOT EXISTS (SELECT 1 FROM lines_gone g WHERE g.rid = l.rid AND g.line_no = l.line_no)),
gone AS (SELECT rid, sum(stop - start)::BIGINT AS n_removed, count(*) AS units_removed, string_agg(start::VARCHAR || ':' || stop::VARCHAR, ',' ORDER BY start) AS spans FROM outermost GROUP BY rid),
lines_left AS (
  SELECT t.rid, t.line_no, coalesce(string_agg(piece, '' ORDER BY t.k) FILTER (o.rid IS NULL), '') AS part FROM told t LEFT JOIN outermost o ON o.rid = t.rid AND o.line_no = t.line_no AND o.k = t.k
  WHERE NOT EXISTS (SELECT 1 FROM lines_gone g WHERE g.rid = t.rid AND g.line_no = t.line_no) GROUP BY ALL),
kept AS (SELECT rid, string_agg(part, chr(10) ORDER BY line_no) AS kept FROM lines_left GROUP BY rid)
SELECT doc_id, coalesce(n_removed, 0) AS n_removed, coalesce(units_removed, 0) AS units_removed, coalesce(spans, '') AS spans, sha256(coalesce(kept, '')) AS kept_sha256
FROM docs LEFT JOIN gone USING (rid) LEFT JOIN kept USING (rid)"""


def _shard_sql() -> str:
    owners = shards.fill_table(SHARDS, SLOTS)
    slot = f"(('0x' || substr(md5(coalesce(doc_id::VARCHAR, '')), 1, 15))::BIGINT % {SLOTS})::INTEGER"
    return f"""
WITH owners AS (SELECT [{",".join(map(str, owners))}]::INTEGER[] AS o),
placed AS (SELECT doc_id, {slot} AS slot FROM documents)
SELECT doc_id, slot, o[slot + 1] AS shard_no, 'shard-' || lpad((o[slot + 1])::VARCHAR, 3, '0') AS shard FROM placed, owners"""


def oracle_sql() -> dict[str, str]:
    return {"op2_secret_scan": _secret_sql(), "op3_decontaminate": _DECONTAM_SQL, "op8_shard": _shard_sql(), "op9_mix": _MIX_SQL, "op10_line_dedup": _LINES_SQL}
