"""Mixing sources to target weights by a multivariate-hypergeometric splitting tree; DataFrame functions only.

Sources get targets by weight, none above ``most`` times its size. A source's documents are dealt into blocks by the
leading digits of a digest of their ids, which is a fixed random permutation of documents. A source of target t and
size s is taken whole floor(t / s) times, and its remaining quota comes from its first blocks in permuted order;
the document on the boundary is taken if that brings the source nearer to its quota. So each source has an exact quota
of block copies.

The splitting tree deals these copies among ``2 ** depth`` output shards. At each node the copies of all its sources
are put in one random order and the first half goes left, so the numbers of each source on the left follow the
multivariate hypergeometric law given the node's. A document is taken once for each shard that drew a copy of its
block; rows within a shard are ordered by a second digest (local shuffle). Ranks within a node come from counts by the
leading two digits of the random key, a table of at most ``2 ** depth * 256`` rows, so no node is ordered in one task.

Only tables of sources, and of blocks of one source (at most ``16 ** digits``), are ordered as a whole. Defined cases:
null texts have size 0; a null source is a source, the last one; repeated rows of one id and size are taken alike; no
words at all gives targets of 0; an empty table gives no rows; other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F

from closedstream.llm.common import staged

WEIGHTS, MOST, DIGITS, DEPTH, SEED = (5.0, 2.0, 1.0), 3.0, 3, 3, "mix-1"


def words(text: Column) -> Column:
    return F.regexp_count(F.coalesce(text.cast("string"), F.lit("")), F.lit(r"[^\x20\x09-\x0D]+")).cast("long")


def targets(sizes: DataFrame, weights: tuple[float, ...] = WEIGHTS, most: float = MOST) -> DataFrame:
    """source, source_size → target, share of one draw and number of whole draws. One row for each source.

    The capped shares have a closed form: with sources ordered by their cap for each unit of weight, the level is the
    first at which what is left over, spread by weight on the sources not yet at their cap, stays below the next cap.
    """
    by_name = Window.orderBy(F.col("source").isNull(), F.encode("source", "UTF-8"))
    turn = (F.row_number().over(by_name) - 1) % len(weights)
    weight = F.element_at(F.array(*map(F.lit, weights)), (turn + 1).cast("int"))
    t = sizes.select("source", "source_size", weight.alias("weight"), F.row_number().over(by_name).alias("nr"))
    cap = F.lit(most) * F.col("source_size")
    everything = Window.partitionBy()
    by_cap = Window.orderBy("at", "nr").rowsBetween(Window.unboundedPreceding, -1)
    t = t.withColumn("at", cap / F.col("weight"))
    t = t.withColumn("full", F.coalesce(F.sum(cap).over(by_cap), F.lit(0.0))).withColumn("open", F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(by_cap), F.lit(0.0)))
    level = (F.sum("source_size").over(everything) - F.col("full")) / F.col("open")
    t = t.withColumn("level", F.min(F.when(level <= F.col("at"), F.struct("at", "nr", level.alias("level")))).over(everything)["level"])
    target = F.least(cap, F.col("level") * F.col("weight"))
    t = t.withColumn("target", F.when(F.col("source_size") > 0, target).otherwise(F.lit(0.0)))
    whole = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size") + F.lit(1e-12))).otherwise(F.lit(0)).cast("long")
    return t.select("source", "source_size", "weight", "target", whole.alias("whole")).withColumn("quota", F.greatest(F.lit(0.0), F.col("target") - F.col("whole") * F.col("source_size")))


def digest(seed: str, *cols: Column) -> Column:
    return F.md5(F.concat_ws("|", F.lit(seed), *[F.coalesce(c.cast("string"), F.lit("")) for c in cols]).cast("binary"))


def dealt(copies: DataFrame, depth: int, digits: int, seed: str) -> DataFrame:
    """Block copies (source, block, copy, partial) with the shard that each is dealt to."""
    out, digits = copies.withColumn("shard", F.lit(0)), min(digits, 2)
    for level in range(depth):
        key = digest(f"{seed}/{level}", F.col("source").isNull().cast("int"), F.col("source"), F.col("block"), F.col("copy"))
        out = out.withColumn("key", key).withColumn("head", F.substring("key", 1, digits))
        heads = out.groupBy("shard", "head").agg(F.count(F.lit(1)).alias("n"))  # at most 2 ** level * 256 rows
        node = Window.partitionBy("shard")
        before = F.coalesce(F.sum("n").over(node.orderBy("head").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
        heads = heads.select("shard", "head", before.alias("before_head"), F.sum("n").over(node).alias("total"))
        rank = F.col("before_head") + F.row_number().over(Window.partitionBy("shard", "head").orderBy("key", "source", "block", "copy"))
        odd = F.ascii(digest(f"{seed}/{level}/odd", F.col("shard"))) % 2  # which side gets one more
        left = rank * 2 <= F.col("total") + odd
        out = out.join(F.broadcast(heads), ["shard", "head"]).withColumn("shard", F.col("shard") * 2 + F.when(left, 0).otherwise(1)).select(*copies.columns, "shard")
    return out


def mixed(docs: DataFrame, weights: tuple[float, ...] = WEIGHTS, most: float = MOST, depth: int = DEPTH, digits: int = DIGITS, seed: str = SEED, keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, size, source_size, target, taken, shards (one for each time it is taken), place; ``keep`` names further columns of ``docs`` to carry on."""
    rows = docs.select(F.col("`doc_id`").cast("long").alias("doc_id"), words(F.col("`text`")).alias("size"), F.col("`source`").cast("string").alias("source"), digest(seed, F.col("`doc_id`")).alias("key"), *[F.col(f"`{c}`").alias(f"kept_{c}") for c in keep])
    rows = rows.withColumn("block", F.substring("key", 1, digits))
    slim = staged(rows.drop(*[f"kept_{c}" for c in keep]), "mix-sizes")  # texts are counted once; from here on a row is a few bytes
    rows = rows if keep else slim
    blocks = slim.groupBy("source", "block").agg(F.sum("size").alias("block_size"))  # at most 16 ** digits a source
    sources = targets(blocks.groupBy("source").agg(F.sum("block_size").alias("source_size")), weights, most)
    so_far = F.coalesce(F.sum("block_size").over(Window.partitionBy("source").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    blocks = blocks.withColumn("before", so_far).join(sources, blocks["source"].eqNullSafe(sources["source"])).drop(sources["source"])
    state = F.when(F.col("before") + F.col("block_size") <= F.col("quota"), 1).when(F.col("before") >= F.col("quota"), 0).otherwise(2)
    blocks = staged(blocks.withColumn("state", state), "mix-quotas")
    # Only boundary blocks, one a source, need an order of their documents: what is taken of them ends at one document.
    b = blocks.filter("state = 2").select(F.col("source").alias("e_source"), F.col("block").alias("e_block"), "before", "quota")
    inner = slim.join(b, slim["source"].eqNullSafe(F.col("e_source")) & (slim["block"] == F.col("e_block")))
    at = F.col("before") + F.coalesce(F.sum("size").over(Window.partitionBy("e_source").orderBy("key", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    edge = inner.withColumn("at", at).filter(F.col("at") + F.col("size") / 2 <= F.col("quota")).groupBy("e_source").agg(F.max(F.struct("key", "doc_id", "size")).alias("edge"))
    copies = blocks.withColumn("n", (F.col("whole") + (F.col("state") > 0).cast("int")).cast("int")).filter("n > 0")
    copies = copies.select("source", "block", F.explode(F.sequence(F.lit(1), F.col("n"))).alias("copy"), "n", "state").select("source", "block", "copy", ((F.col("copy") == F.col("n")) & (F.col("state") == 2)).alias("partial"))
    dealt_ = dealt(copies, depth, digits, seed).groupBy("source", "block").agg(F.sort_array(F.collect_list(F.when(~F.col("partial"), F.col("shard")))).alias("full"), F.max(F.when(F.col("partial"), F.col("shard"))).alias("partial"))
    s, k = dealt_.withColumnRenamed("source", "s").withColumnRenamed("block", "k"), F.col
    plan = blocks.join(s, blocks["source"].eqNullSafe(k("s")) & (blocks["block"] == k("k")), "left").join(edge, blocks["source"].eqNullSafe(k("e_source")) & (k("state") == 2), "left")
    # Written, so that its size is known: few blocks are sent to all tasks, many are joined by a shuffle of documents on their block.
    plan = staged(plan.select(k("source").alias("p_source"), k("block").alias("p_block"), "source_size", "target", F.coalesce("full", F.array().cast("array<int>")).alias("full"), "partial", "edge"), "mix-plan")
    got = rows.join(plan, rows["source"].eqNullSafe(k("p_source")) & (rows["block"] == k("p_block")))
    inside = k("edge").isNotNull() & (F.struct("key", "doc_id", "size") <= k("edge"))
    shards = F.when(inside, F.sort_array(F.array_append("full", k("partial")))).otherwise(k("full"))
    got = got.withColumn("shards", shards)
    return got.select("doc_id", "size", "source_size", "target", (k("size") * F.size("shards")).alias("taken"), "shards", digest(f"{seed}/place", k("doc_id")).alias("place"), *[F.col(f"kept_{c}").alias(c) for c in keep if c != "doc_id"])


def _split(level: int) -> str:
    """One level of the tree: each node's copies in random order, the first half left."""
    key = f"md5('{SEED}/{level}|' || CAST(CAST(source IS NULL AS INTEGER) AS VARCHAR) || '|' || coalesce(source, '') || '|' || block || '|' || CAST(copy AS VARCHAR))"
    return f"""n{level + 1} AS (
  SELECT source, block, copy, part, shard * 2 + CASE WHEN 2 * row_number() OVER (PARTITION BY shard ORDER BY {key}, source, block, copy)
         <= count(*) OVER (PARTITION BY shard) + ascii(md5('{SEED}/{level}/odd|' || CAST(shard AS VARCHAR))) % 2 THEN 0 ELSE 1 END AS shard
  FROM n{level})"""


#: The same for DuckDB: one order over each source and each node of the tree, and the level found by cases.
ORACLE = f"""
WITH d AS (
  SELECT doc_id, source, md5('{SEED}|' || coalesce(CAST(doc_id AS VARCHAR), '')) AS k,
         CAST(len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+')) AS BIGINT) AS size
  FROM documents),
s AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size,
         CASE (row_number() OVER (ORDER BY source IS NULL, encode(source)) - 1) % 3 WHEN 0 THEN 5.0::DOUBLE WHEN 1 THEN 2.0::DOUBLE ELSE 1.0::DOUBLE END AS w,
         row_number() OVER (ORDER BY source IS NULL, encode(source)) AS nr
  FROM d GROUP BY source),
c AS (
  SELECT *, 3.0::DOUBLE * source_size / w AS at_level FROM s),
l AS (
  SELECT *, ((sum(source_size) OVER ())::DOUBLE - coalesce(sum(3.0::DOUBLE * source_size) OVER (ORDER BY at_level, nr ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
         / (sum(w) OVER () - coalesce(sum(w) OVER (ORDER BY at_level, nr ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)) AS lev
  FROM c),
t AS (
  SELECT source, source_size, CASE WHEN source_size > 0 THEN least(3.0::DOUBLE * source_size, (SELECT max(lev) FROM l) * w) ELSE 0 END AS target
  FROM l),
q AS (
  SELECT *, CASE WHEN source_size > 0 THEN CAST(floor(target / source_size + 1e-12) AS BIGINT) ELSE 0 END AS whole FROM t),
o AS (
  SELECT d.*, q.source_size, q.target, q.whole, greatest(0, q.target - q.whole * q.source_size) AS quota,
         coalesce(sum(size) OVER (PARTITION BY d.source ORDER BY k, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before
  FROM d JOIN q ON d.source IS NOT DISTINCT FROM q.source),
bl AS (
  SELECT source, substr(k, 1, {DIGITS}) AS block, min(before) AS start, sum(size) AS block_size, any_value(quota) AS quota, any_value(whole) AS whole FROM o GROUP BY ALL),
st AS (
  SELECT *, CASE WHEN start + block_size <= quota THEN 1 WHEN start >= quota THEN 0 ELSE 2 END AS state FROM bl),
n0 AS (
  SELECT source, block, copy, copy = whole + 1 AND state = 2 AS part, 0 AS shard FROM st, unnest(range(1, whole + CASE WHEN state > 0 THEN 2 ELSE 1 END)) AS t(copy)),
{", ".join(map(_split, range(DEPTH)))},
sh AS (
  SELECT source, block, list(shard) FILTER (NOT part) AS full_copies, max(shard) FILTER (part) AS part_shard FROM n{DEPTH} GROUP BY ALL),
z AS (
  SELECT o.*, coalesce(full_copies, []) AS f, part_shard FROM o JOIN st ON o.source IS NOT DISTINCT FROM st.source AND substr(o.k, 1, {DIGITS}) = st.block
  LEFT JOIN sh ON sh.source IS NOT DISTINCT FROM st.source AND sh.block = st.block),
y AS (
  SELECT *, CASE WHEN part_shard IS NOT NULL AND before + size / 2.0 <= quota THEN list_sort(list_append(f, part_shard)) ELSE list_sort(f) END AS shards FROM z)
SELECT doc_id, size, source_size, target, CAST(size * len(shards) AS BIGINT) AS taken, array_to_string(shards, ',') AS shards FROM y
"""
