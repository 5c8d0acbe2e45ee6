"""Every registered query of the closed-pattern engine. Codes are shown as text; each column has its name on both sides."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from closedstream.functions import trees
from closedstream.functions.storage import importable, shared_folder
from closedstream.operators import galois, itemsets, maintain, mining
from closedstream.operators.baselines import LabelledBatchBaseline
from closedstream.operators.relaxed import Linear, Logarithmic, bounds
from closedstream.plans import oracles as O, workloads
from closedstream.sources import trees as src
from closedstream.streaming import miners, trees as windows

QUERIES, ORACLES = {}, {}
K4, K5 = 4, 5


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


def shown(df: DataFrame, *cols: str) -> DataFrame:
    return df.withColumn("code", trees.text("code")).select(*(cols or df.columns))


def scratch(spark: SparkSession, name: str) -> str:
    return shared_folder(spark, f"{name}-{uuid.uuid4().hex}")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shown(mining.BatchClosedMiner("ordered", 1).mine(src.session_trees(spark, sf_dir)), "code", "size", "support")


# --- pattern primitives ------------------------------------------------------------------------------------------
@query(f"WITH {O.ORDERS} SELECT tid, {O.text('code')} AS code FROM codes")
def tree_codes_orders(spark, sf_dir):
    return shown(src.order_trees(spark, sf_dir), "tid", "code")


@query(f"WITH {O.SESSIONS} SELECT user_id, day, {O.text('code')} AS code FROM codes")
def tree_codes_sessions(spark, sf_dir):
    return shown(src.session_trees(spark, sf_dir), "user_id", "day", "code")


@query(f"""WITH {O.SESSIONS}, n AS (SELECT user_id, day, pos - 1 AS pos, code[pos] AS depth FROM codes, unnest(range(1, len(code) + 1)) AS t(pos))
SELECT a.user_id, a.day, CAST(a.pos AS INTEGER) AS pos, a.depth, CAST(max(b.pos) AS INTEGER) AS parent_pos FROM n a LEFT JOIN n b ON a.user_id = b.user_id AND a.day = b.day AND b.pos < a.pos AND b.depth = a.depth - 1 GROUP BY ALL""")
def tree_nodes(spark, sf_dir):
    return trees.nodes(src.session_trees(spark, sf_dir), "user_id", "day").drop("n_children")


@query(f"WITH {O.ORDERS} SELECT TRUE AS valid, count(*) AS trees FROM codes")
def tree_valid(spark, sf_dir):
    return src.order_trees(spark, sf_dir).groupBy(trees.is_valid("code").alias("valid")).agg(F.count(F.lit(1)).alias("trees"))


@query(f"""WITH {O.ORDERS}, x AS (SELECT len(code) AS n_nodes, list_max(code) AS height, len(list_filter(range(1, len(code) + 1), lambda i: i = len(code) OR code[i + 1] <= code[i])) AS leaves, len(list_filter(code, lambda v: v = 1)) AS root_children FROM codes)
SELECT CAST(n_nodes AS INTEGER) AS n_nodes, height, CAST(leaves AS INTEGER) AS leaves, CAST(root_children AS INTEGER) AS root_children, count(*) AS trees FROM x GROUP BY ALL""")
def tree_stats(spark, sf_dir):
    return trees.stats(src.order_trees(spark, sf_dir)).groupBy("n_nodes", "height", "leaves", "root_children").agg(F.count(F.lit(1)).alias("trees"))


@query(f"WITH {O.canonical(O.ORDERS)} SELECT {O.text('canon.code')} AS code, CAST(sum(w) AS BIGINT) AS weight FROM canon JOIN shapes USING (sid) GROUP BY 1")
def canonical_shapes(spark, sf_dir):
    return shown(mining.compact(src.order_trees(spark, sf_dir), "unordered"))


@query(f"""WITH {O.SESSIONS}, b AS (SELECT code, pos, coalesce(list_min(list_filter(range(pos + 1, len(code) + 1), lambda j: code[j] <= code[pos])), len(code) + 1) AS stop FROM codes, unnest(range(1, len(code) + 1)) AS t(pos))
SELECT array_to_string(list_transform(code[pos:stop - 1], lambda d: d - code[pos]), ',') AS code, count(*) AS nodes FROM b GROUP BY 1""")
def bottom_up_subtrees(spark, sf_dir):
    t = src.session_trees(spark, sf_dir).select("code", F.posexplode("code").alias("pos", "d"))
    return shown(t.select(trees.bottom_up("code", F.col("pos")).alias("code")).groupBy("code").agg(F.count(F.lit(1)).alias("nodes")))


def _containing(spark, sf_dir, kind, pattern):
    return galois.tau(src.order_trees(spark, sf_dir), kind, [pattern]).select("tid")


_PAIR = "SELECT DISTINCT tid FROM (SELECT tid, sid FROM codes JOIN shapes ON code = shape) c WHERE EXISTS"


@query(f"WITH {O.ORDERS}, {O.SHAPES}, {O.nodes_cte()} {_PAIR} (SELECT 1 FROM p a JOIN p b ON b.sid = a.sid AND b.par = a.par AND b.pos > a.pos JOIN p x ON x.sid = a.sid AND x.par = b.pos WHERE a.sid = c.sid)")
def contain_ordered(spark, sf_dir):
    return _containing(spark, sf_dir, "ordered", (0, 1, 1, 2))


@query(f"WITH {O.ORDERS}, {O.SHAPES}, {O.nodes_cte()} {_PAIR} (SELECT 1 FROM p a JOIN p b ON b.sid = a.sid AND b.par = a.par AND b.pos <> a.pos JOIN p x ON x.sid = a.sid AND x.par = b.pos WHERE a.sid = c.sid)")
def contain_unordered(spark, sf_dir):
    return _containing(spark, sf_dir, "unordered", (0, 1, 1, 2))


_STOP = "b AS (SELECT sid, pos, coalesce(list_min(list_filter(range(pos + 1, len(shape) + 1), lambda j: shape[j] <= shape[pos])), len(shape) + 1) AS stop FROM shapes, unnest(range(1, len(shape) + 1)) AS t(pos))"


@query(f"WITH {O.ORDERS}, {O.SHAPES}, {_STOP} {_PAIR} (SELECT 1 FROM b r JOIN b x ON x.sid = r.sid AND x.pos > r.pos AND x.pos < r.stop JOIN b y ON y.sid = r.sid AND y.pos >= x.stop AND y.pos < r.stop WHERE r.sid = c.sid AND y.stop > y.pos + 1)")
def contain_embedded(spark, sf_dir):
    return _containing(spark, sf_dir, "embedded", (0, 1, 1, 2))


@query(f"WITH {O.ITEMSETS} SELECT tid FROM codes WHERE list_has_all(code, [1, 3])")
def itemset_contain(spark, sf_dir):
    pattern = F.array(F.lit(1), F.lit(3))
    return src.itemsets(spark, sf_dir).filter(F.size(F.array_except(pattern, F.col("code"))) == 0).select("tid")


@query(f"WITH {O.HOURS} SELECT DISTINCT a.user_id, a.day FROM u a JOIN u b ON a.user_id = b.user_id AND a.day = b.day AND b.h > a.h WHERE a.k = 1 AND b.k = 2")
def sequence_contain(spark, sf_dir):
    return galois.tau(src.sequences(spark, sf_dir), "sequence", [(1, -1, 2)]).select("user_id", "day")


_LEAF = "leaf AS (SELECT DISTINCT code, i = len(code) + 1 AS tail, list_concat(list_append(code[1:i - 1], CAST(d AS INTEGER)), code[i:len(code)]) AS g FROM (SELECT DISTINCT code FROM codes), unnest(range(2, len(code) + 2)) AS r(i), unnest(range(1, code[i - 1] + 2)) AS s(d) WHERE i = len(code) + 1 OR code[i] <= d)"


@query(f"""WITH {O.SESSIONS}, {_LEAF} SELECT {O.text('code')} AS code, 'anywhere' AS place, {O.text('g')} AS grown FROM (SELECT DISTINCT code, g FROM leaf)
UNION ALL SELECT {O.text('code')}, 'right_spine', {O.text('g')} FROM leaf WHERE tail
UNION ALL SELECT DISTINCT {O.text('code')}, 'root', {O.text('list_prepend(0, list_transform(code, lambda x: x + 1))')} FROM codes""")
def pattern_growth(spark, sf_dir):
    """One-step superpatterns of every shape of a session."""
    t = src.session_trees(spark, sf_dir).select("code").distinct()
    places = F.array(*(F.struct(F.lit(w).alias("place"), trees.grown(w)("code").alias("codes")) for w in ("right_spine", "anywhere", "root")))
    each = t.select("code", F.explode(places).alias("p")).select("code", "p.place", F.explode("p.codes").alias("grown"))
    return each.select(trees.text("code").alias("code"), "place", trees.text("grown").alias("grown"))


@query(O.recursive(f"{O.SESSIONS}, f AS (SELECT code, count(*) AS support FROM codes GROUP BY code), {O.REDUCED}", "SELECT DISTINCT array_to_string(code, ',') AS code, array_to_string(r, ',') AS reduced FROM red"))
def pattern_reductions(spark, sf_dir):
    t = src.session_trees(spark, sf_dir).select("code").distinct()
    return t.select("code", F.explode(trees.reductions("code")).alias("r")).select(trees.text("code").alias("code"), trees.text("r").alias("reduced"))


@query(f"WITH {O.ITEMSETS} SELECT tid, array_to_string(list_sort(list_intersect(code, [0, 1, 2, 3])), ',') AS items FROM codes")
def itemset_intersect(spark, sf_dir):
    return src.itemsets(spark, sf_dir).select("tid", trees.text(F.array_sort(F.array_intersect("code", F.array(*map(F.lit, range(4)))))).alias("items"))


@query()
def labelled_pages(spark, sf_dir):
    out = LabelledBatchBaseline(2, 10).mine(src.page_trees(spark, sf_dir))
    return shown(out.withColumn("labels", F.array_join("labels", ",")))


# --- Galois layer and batch mining -------------------------------------------------------------------------------
@query(f"WITH {O.SESSIONS}, {O.SHAPES}, {O.nodes_cte()} SELECT user_id, day FROM codes JOIN shapes ON code = shape WHERE EXISTS (SELECT 1 FROM p a JOIN p b ON a.sid = b.sid AND a.par = b.par AND b.pos > a.pos WHERE a.sid = shapes.sid) AND EXISTS (SELECT 1 FROM p a JOIN p b ON a.sid = b.sid AND b.par = a.pos WHERE a.par IS NOT NULL AND a.sid = shapes.sid)")
def galois_tau(spark, sf_dir):
    return galois.tau(src.session_trees(spark, sf_dir), "ordered", [(0, 1, 1), (0, 1, 2)]).select("user_id", "day")


@query(f"WITH {O.ITEMSETS}, n AS (SELECT count(*) AS n FROM codes WHERE list_has_all(code, [2, 5])), i AS (SELECT x FROM codes, unnest(code) AS t(x), n WHERE list_has_all(code, [2, 5]) GROUP BY x, n HAVING count(*) = n) SELECT array_to_string(list(x ORDER BY x), ',') AS code FROM i")
def closure_itemset(spark, sf_dir):
    return shown(galois.closure(src.itemsets(spark, sf_dir), "itemset", (2, 5)))


@query()
def galois_sigma_trees(spark, sf_dir):
    return shown(galois.sigma(galois.tau(src.session_trees(spark, sf_dir), "ordered", [(0, 1, 1, 2)]), "ordered"))


@query(f"WITH {O.ORDERS} SELECT {O.text('code')} AS code, count(*) AS weight FROM codes GROUP BY code")
def shape_weights_orders(spark, sf_dir):
    return shown(mining.compact(src.order_trees(spark, sf_dir)))


def _sparse(spark, sf_dir):
    """Orders as sets of suppliers modulo 200: few sets share much, so closed and frequent differ."""
    return src.itemsets(spark, sf_dir, 200)


def _frequent(source, kind, k, strategy, least=10):
    def run(spark, sf_dir):
        return shown(mining.frequent(mining.compact(source(spark, sf_dir), kind), kind, least, k, strategy))

    return run


for name_, source_, sql_, kind_, k_, strategy_ in (
    ("frequent_orders_k4", src.order_trees, O.ORDERS, "ordered", K4, "occurrence"),
    ("frequent_sessions_k5", src.session_trees, O.SESSIONS, "ordered", K5, "occurrence"),
    ("frequent_orders_k4_enumerate", src.order_trees, O.ORDERS, "ordered", K4, "enumerate"),
    ("frequent_sessions_k5_candidates", src.session_trees, O.SESSIONS, "ordered", K5, "candidates"),
    ("frequent_unordered_k4", src.order_trees, O.ORDERS, "unordered", K4, "enumerate"),
    ("frequent_unordered_k4_occurrence", src.order_trees, O.ORDERS, "unordered", K4, "occurrence"),
):
    QUERIES[name_] = _frequent(source_, kind_, k_, strategy_)
    ORACLES[name_] = O.frequent_sql(sql_, k_, 10, kind_ == "unordered")


@query(O.closed_sql(O.ORDERS, K4, 10))
def closed_orders_k4(spark, sf_dir):
    return shown(mining.BatchClosedMiner("ordered", 10, K4).mine(src.order_trees(spark, sf_dir)), "code", "size", "support")


@query(O.closed_sql(O.SESSIONS, K5, 10))
def closed_sessions_k5(spark, sf_dir):
    return shown(mining.BatchClosedMiner("ordered", 10, K5).mine(src.session_trees(spark, sf_dir)), "code", "size", "support")


@query(O.closed_sql(O.SESSIONS, 99, 1))
def closed_sessions_full(spark, sf_dir):
    return flagship(spark, sf_dir)


@query()
def closed_unordered_full(spark, sf_dir):
    return shown(mining.BatchClosedMiner("unordered", 1).mine(src.session_trees(spark, sf_dir)), "code", "size", "support")


@query(O.frequent_sql(O.SESSIONS, K5, 1))
def expand_equals_frequent(spark, sf_dir):
    closed = mining.BatchClosedMiner("ordered", 1, K5).mine(src.session_trees(spark, sf_dir))
    return shown(mining.sized(maintain.expand(closed, "ordered", K5), "ordered"), "code", "size", "support")


@query(f"WITH {O.itemset_supports(least=2)} {O.CLOSED_SETS}")
def closed_itemsets(spark, sf_dir):
    return shown(mining.BatchClosedMiner("itemset", 2).mine(_sparse(spark, sf_dir)), "code", "size", "support")


@query(f"WITH {O.itemset_supports(least=2, largest=3)} {O.CLOSED_SETS}")
def closed_itemsets_k3_candidates(spark, sf_dir):
    return shown(mining.BatchClosedMiner("itemset", 2, 3).mine(_sparse(spark, sf_dir)), "code", "size", "support")


@query(f"WITH {O.itemset_supports(least=10, largest=3)} SELECT array_to_string(items, ',') AS code, CAST(len(items) AS INTEGER) AS size, support FROM f")
def frequent_itemsets_fpgrowth(spark, sf_dir):
    """The library's own frequent itemsets, as a second opinion on the frequent level."""
    from pyspark.ml.fpm import FPGrowth

    t = _sparse(spark, sf_dir).cache()
    n = t.count()
    got = FPGrowth(itemsCol="code", minSupport=10 / n, minConfidence=1.0).fit(t).freqItemsets
    out = got.filter((F.col("freq") >= 10) & (F.size("items") <= 3)).select(trees.text(F.array_sort("items")).alias("code"), F.size("items").alias("size"), F.col("freq").alias("support"))
    return out


@query(O.recursive(O.sequences(4, 5), f"SELECT {O.text('code')} AS code, CAST(n AS INTEGER) AS size, support FROM closed"))
def closed_sequences(spark, sf_dir):
    return shown(mining.BatchClosedMiner("sequence", 5, 4).mine(src.sequences(spark, sf_dir)), "code", "size", "support")


# --- relaxed support ---------------------------------------------------------------------------------------------
_TOTAL = "(SELECT count(*) FROM codes)"
_LINEAR = f"least(9, {{s}} * 10 // {_TOTAL})"
_LOWS = f", lows AS (SELECT i, CAST(ceil(round(pow(greatest(2, {_TOTAL}), 1.0 / 10) ** i, 9)) AS BIGINT) AS lo FROM range(0, 10) t(i))"
_LOG = "((SELECT count(*) FROM lows WHERE lo <= {s}) - 1)"


def _relaxed(spark, sf_dir, scale):
    return shown(mining.BatchClosedMiner("ordered", 1, K5, scale).mine(src.session_trees(spark, sf_dir)), "code", "size", "support", "interval_id")


@query(O.closed_sql(O.SESSIONS, K5, 1, _LINEAR))
def closed_linear_n10(spark, sf_dir):
    return _relaxed(spark, sf_dir, Linear(10))


@query(O.closed_sql(O.SESSIONS, K5, 1, _LOG, _LOWS))
def closed_log_n10(spark, sf_dir):
    return _relaxed(spark, sf_dir, Logarithmic(10))


def _ids(spark, sf_dir, scale):
    shapes = mining.compact(src.session_trees(spark, sf_dir))
    total = shapes.agg(F.sum("weight")).first()[0]
    return shown(mining.frequent(shapes, "ordered", 1, K5).select("code", "support", scale.of(F.col("support"), total).alias("interval_id")))


@query(O.recursive(O.frequent(O.SESSIONS, K5, 1), f"SELECT {O.text('code')} AS code, support, CAST({_LINEAR.format(s='support')} AS BIGINT) AS interval_id FROM f"))
def relaxed_linear_ids(spark, sf_dir):
    return _ids(spark, sf_dir, Linear(10))


@query(O.recursive(O.frequent(O.SESSIONS, K5, 1) + _LOWS, f"SELECT {O.text('code')} AS code, support, CAST({_LOG.format(s='support')} AS BIGINT) AS interval_id FROM f"))
def relaxed_log_ids(spark, sf_dir):
    return _ids(spark, sf_dir, Logarithmic(10))


@query(f"""WITH {O.SESSIONS}{_LOWS}, t AS (SELECT count(*) AS n FROM codes),
lin AS (SELECT i, CAST(ceil(i * n / 10.0) AS BIGINT) AS lo, n FROM range(0, 10) r(i), t)
SELECT 'linear' AS scale, i, lo, coalesce(lead(lo) OVER (ORDER BY i), n + 1) - 1 AS hi FROM lin
UNION ALL SELECT 'logarithmic', i, lo, coalesce(lead(lo) OVER (ORDER BY i), n + 1) - 1 FROM lows, t""")
def relaxed_bounds(spark, sf_dir):
    return bounds(spark, src.session_trees(spark, sf_dir).count(), Linear(10), Logarithmic(10))


# --- stream maintenance ------------------------------------------------------------------------------------------
def _halves(spark, sf_dir):
    t = _sparse(spark, sf_dir)
    return t.filter("tid % 2 = 0"), t.filter("tid % 2 = 1")


def _closed_sets(t):
    return mining.BatchClosedMiner("itemset", 1).mine(t)


@query(f"WITH {O.itemset_supports()} {O.CLOSED_SETS}")
def merge_equals_remine_itemset(spark, sf_dir):
    a, b = _halves(spark, sf_dir)
    return shown(maintain.merge(_closed_sets(a), _closed_sets(b), "itemset", "expand"), "code", "size", "support")


@query(f"WITH {O.itemset_supports(where='tid % 2 = 0')} {O.CLOSED_SETS}")
def remove_equals_remine_itemset(spark, sf_dir):
    a, b = _halves(spark, sf_dir)
    return shown(maintain.remove(_closed_sets(a.unionByName(b)), _closed_sets(b), "itemset"), "code", "size", "support")


@query(O.closed_sql(O.SESSIONS, K4, 1))
def merge_trees_intersect_k4(spark, sf_dir):
    t = src.session_trees(spark, sf_dir)
    m = mining.BatchClosedMiner("ordered", 1, K4)
    return shown(maintain.merge(m.mine(t.filter("user_id % 2 = 0")), m.mine(t.filter("user_id % 2 = 1")), "ordered", "intersect", K4), "code", "size", "support")


@query(f"WITH {O.itemset_supports(least=20)}, b AS (SELECT x.items AS lo, y.items AS hi FROM closed x JOIN closed y ON len(y.items) > len(x.items) AND list_has_all(y.items, x.items)) SELECT array_to_string(lo, ',') AS sub_code, array_to_string(hi, ',') AS super_code FROM b WHERE NOT EXISTS (SELECT 1 FROM b u JOIN b v ON u.hi = v.lo WHERE u.lo = b.lo AND v.hi = b.hi)")
def lattice_cover_itemset(spark, sf_dir):
    return maintain.cover(mining.BatchClosedMiner("itemset", 20).mine(_sparse(spark, sf_dir)), "itemset", complete=True).select(trees.text("sub_code").alias("sub_code"), trees.text("super_code").alias("super_code"))


@query(f"WITH {O.itemset_supports(least=20)} SELECT array_to_string(x.items, ',') AS small, array_to_string(y.items, ',') AS big, y.support FROM closed x JOIN closed y ON len(y.items) > len(x.items) AND list_has_all(y.items, x.items)")
def containment_join_itemset(spark, sf_dir):
    """Theta join by containment: each task holds the sets with one item, and walks down from each set to those above it."""
    pairs = itemsets.pairs(mining.BatchClosedMiner("itemset", 20).mine(_sparse(spark, sf_dir)))
    return pairs.select(trees.text("sub_code").alias("small"), trees.text("super_code").alias("big"), "support")


@query(f"WITH {O.ITEMSETS}, o AS (SELECT o_custkey, code FROM codes JOIN orders ON o_orderkey = tid), n AS (SELECT o_custkey, count(*) AS n FROM o GROUP BY 1), i AS (SELECT o_custkey, x FROM o, unnest(code) AS t(x) GROUP BY o_custkey, x HAVING count(*) = (SELECT n FROM n WHERE n.o_custkey = o.o_custkey)) SELECT o_custkey AS customer, array_to_string(list(x ORDER BY x), ',') AS code FROM i GROUP BY 1")
def galois_sigma_itemset(spark, sf_dir):
    """What all orders of a customer have in common."""
    t, o = src.itemsets(spark, sf_dir), src.table(spark, sf_dir, "orders").select("o_orderkey", F.col("o_custkey").alias("customer"))
    return shown(galois.sigma_itemset(t.join(o, t["tid"] == o["o_orderkey"]).select("customer", "code"), "customer"), "customer", "code")


def _by_days(spark, sf_dir, miner, days_a_batch=5):
    t = src.session_trees(spark, sf_dir).withColumn("b", F.floor(F.datediff(F.to_date("day"), F.lit("2024-01-01").cast("date")) / days_a_batch)).cache()
    for b in sorted(r.b for r in t.select("b").distinct().collect()):
        miner.update(t.filter(F.col("b") == b), int(b))
    return shown(miner.closed(), "code", "size", "support")


@query(O.closed_sql(O.SESSIONS, K4, 1))
def incremental_final_k4(spark, sf_dir):
    return _by_days(spark, sf_dir, miners.IncrementalClosedMiner(spark, scratch(spark, "inc"), max_size=K4))


@query(O.closed_sql(O.SESSIONS.replace("FROM events", "FROM events WHERE ts >= TIMESTAMP '2024-01-21'"), K4, 1))
def sliding_final_k4(spark, sf_dir):
    return _by_days(spark, sf_dir, miners.SlidingClosedMiner(spark, scratch(spark, "sl"), max_size=K4, window=2))


def _parts(spark, sf_dir):
    t, m = src.session_trees(spark, sf_dir), mining.BatchClosedMiner("ordered", 3, 6)
    return (m.mine(t.filter(c)).select("code") for c in ("day < '2024-01-16'", "day >= '2024-01-16'"))


def _difference(first: str, second: str) -> str:
    one = O.closed_sql(O.SESSIONS.replace("FROM events", f"FROM events WHERE ts {first} TIMESTAMP '2024-01-16'"), 6, 3)
    two = O.closed_sql(O.SESSIONS.replace("FROM events", f"FROM events WHERE ts {second} TIMESTAMP '2024-01-16'"), 6, 3)
    return f"SELECT code FROM ({one}) EXCEPT SELECT code FROM ({two})"


@query(_difference(">=", "<"))
def closed_appeared(spark, sf_dir):
    a, b = _parts(spark, sf_dir)
    return shown(b.subtract(a))


@query(_difference("<", ">="))
def closed_vanished(spark, sf_dir):
    a, b = _parts(spark, sf_dir)
    return shown(a.subtract(b))


@query("SELECT * FROM (VALUES ('before', 20), ('mixed', 40), ('after', 20)) t(phase, closed)")
def drift_pool_counts(spark, sf_dir):
    t = src.scripted_trees(spark, sf_dir).cache()
    m = mining.BatchClosedMiner("ordered", 1)
    rows = [(name, m.mine(part).count()) for name, part in (("before", t.filter("first")), ("mixed", t), ("after", t.filter("not first")))]
    return spark.createDataFrame(rows, "phase string, closed int")


@query()
def drift_curves(spark, sf_dir):
    """Fixed windows, growing window and adaptive window on a stream with two drifts (E3)."""
    n = src.order_trees(spark, sf_dir).count()
    quarter = n // 4 // 50 * 50
    curves = workloads.drift_curves(workloads.drift_groups(spark, sf_dir, quarter, max(50, quarter // 60)), (quarter, 2 * quarter), max_size=4)
    return spark.createDataFrame([(k, at, c) for k, v in curves.items() for at, c in v], "miner string, trees long, closed long")


@query()
def drift_strategies(spark, sf_dir):
    """Both adaptive strategies on the scripted stream (E4)."""
    t = src.scripted_trees(spark, sf_dir)
    m = workloads.strategies(workloads.grouped(t, max(20, t.count() // 600)))
    return spark.createDataFrame([(s, *row) for s, x in m.items() for row in x.curve], "strategy string, trees long, closed long, width long, cut boolean")


def _curve() -> str:
    n = "(SELECT count(*) FROM codes)"
    ids = {f"lin{k}": f"least({k - 1}, support * {k} // {n})" for k in (10, 100, 1000, 10000)}
    lows = ", ".join(f"lows{k} AS (SELECT list(CAST(ceil(round(pow(greatest(2, {n}), 1.0 / {k}) ** i, 9)) AS BIGINT) ORDER BY i) AS l FROM range(0, {k}) t(i))" for k in (10, 100, 1000, 10000))
    ids |= {f"log{k}": f"len(list_filter((SELECT l FROM lows{k}), lambda x: x <= support))" for k in (10, 100, 1000, 10000)}
    marked = "m AS (SELECT code, support, " + ", ".join(f"{e} AS {k}" for k, e in ids.items()) + " FROM f)"
    count = lambda e: f"(SELECT count(*) FROM m a LEFT JOIN (SELECT r, max({e}) AS top FROM red JOIN m USING (code) GROUP BY r) u ON a.code = u.r WHERE top IS NULL OR top <> a.{e})"
    rows = ["SELECT 'exact' AS scale, NULL::BIGINT AS intervals, " + count("support").replace("max(support)", "max(m.support)") + " AS closed"]
    rows += [f"SELECT '{name}', {k}, {count(short + str(k))}" for name, short in (("linear", "lin"), ("logarithmic", "log")) for k in (10, 100, 1000, 10000)]
    return O.recursive(f"{O.frequent(O.SESSIONS, 99, 1)}, {O.REDUCED}, {lows}, {marked}", " UNION ALL ".join(rows))


@query(_curve())
def interval_curve(spark, sf_dir):
    """Closed patterns by number of intervals (E5)."""
    return spark.createDataFrame(workloads.intervals(spark, sf_dir), "scale string, intervals long, closed long")


@query(O.closed_sql(O.VISITS, 5, 30))
def visit_trees_k5(spark, sf_dir):
    return shown(mining.BatchClosedMiner("ordered", 30, 5).mine(src.visit_trees(spark, sf_dir)), "code", "size", "support")


@query()
def page_trees_k4(spark, sf_dir):
    return shown(mining.BatchClosedMiner("ordered", 30, 4).mine(src.page_trees(spark, sf_dir)), "code", "size", "support")


@query(O.closed_sql(O.HIERARCHY, 3, 10))
def hierarchy_trees_k3(spark, sf_dir):
    return shown(mining.BatchClosedMiner("unordered", 10, 3, strategy="candidates").mine(src.hierarchy_trees(spark, sf_dir)), "code", "size", "support")


@query("WITH o AS (SELECT conv_id AS tid, turn, role, row_number() OVER (PARTITION BY conv_id ORDER BY turn) AS i FROM conversations), x AS (SELECT *, sum(CASE WHEN role <> 'assistant' THEN 1 ELSE 0 END) OVER (PARTITION BY tid ORDER BY turn, role ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS q, min(CASE WHEN role = 'assistant' THEN i END) OVER (PARTITION BY tid) AS fa FROM o) SELECT tid, array_to_string(list_prepend(0, list(CASE WHEN role = 'assistant' AND (coalesce(q, 0) > 0 OR i > fa) THEN 2 ELSE 1 END ORDER BY turn)), ',') AS code FROM x GROUP BY tid")
def thread_codes(spark, sf_dir):
    return shown(src.thread_trees(spark, sf_dir), "tid", "code")


# --- surrounding operators ---------------------------------------------------------------------------------------
@query("SELECT event_type, count(*) AS events, round(sum(value), 4) AS total FROM events WHERE ts >= TIMESTAMP '2024-01-10' GROUP BY event_type")
def scan_events(spark, sf_dir):
    e = src.table(spark, sf_dir, "events").filter(F.col("ts") >= F.lit("2024-01-10").cast("timestamp_ntz"))
    return e.groupBy("event_type").agg(F.count(F.lit(1)).alias("events"), F.round(F.sum("value"), 4).alias("total"))


@query(f"WITH {O.ORDERS} SELECT tid, {O.text('code')} AS code FROM codes WHERE len(list_filter(code, lambda x: x = 1)) >= 2 AND list_contains(code, 3)")
def trees_with_fork(spark, sf_dir):
    """Predicates on codes: a fork at the root and some node at depth 3."""
    fork = F.exists("code", lambda x: x == 3) & (F.size(F.filter("code", lambda x: x == 1)) >= 2)
    return shown(src.order_trees(spark, sf_dir).filter(F.array_contains("code", 3) & fork), "tid", "code")


@query(O.recursive(f"{O.frequent(O.SESSIONS, K5, 10)}, {O.REDUCED}", f"SELECT {O.text('f.code')} AS code, f.support, top AS above FROM f JOIN above ON f.code = above.r"))
def closed_vs_reductions(spark, sf_dir):
    """Sort-merge join of patterns with what their one-step superpatterns reduce to; both sides may be large."""
    f = mining.frequent(mining.compact(src.session_trees(spark, sf_dir)), "ordered", 10, K5)
    up = f.select(F.explode(trees.reductions("code")).alias("code"), "support").groupBy("code").agg(F.max("support").alias("above"))
    return shown(f.join(up.hint("merge"), "code"), "code", "support", "above")


@query(O.recursive(O.frequent(O.SESSIONS, K4, 1).replace("FROM codes GROUP BY code)", "FROM codes GROUP BY code)", 1) + f", top AS (SELECT code FROM f WHERE support >= 100)", f"SELECT user_id, day FROM codes WHERE code IN (SELECT code FROM top)"))
def semi_frequent(spark, sf_dir):
    """Sessions that are themselves a pattern of support 100 or more: left semi join on the code."""
    t = src.session_trees(spark, sf_dir)
    top = mining.frequent(mining.compact(t), "ordered", 100, K4).select("code")
    return t.join(top, "code", "left_semi").select("user_id", "day")


@query(O.recursive(O.frequent(O.SESSIONS, 3, 1), "SELECT array_to_string(shape, ',') AS shape, array_to_string(c, ',') AS code FROM (SELECT DISTINCT sid, c FROM occ) JOIN shapes USING (sid)"))
def sql_udtf_subpatterns(spark, sf_dir):
    """The SQL surface: registered functions and a table function over a view."""
    from closedstream.plans import surface

    surface.register(spark)
    src.session_trees(spark, sf_dir).select("code").distinct().createOrReplaceTempView("closedstream_shapes")
    return spark.sql("SELECT tree_text(s.code) AS shape, tree_text(p.code) AS code FROM closedstream_shapes s, LATERAL subpatterns(s.code, 3) p")


@query()
def sampled_occurrences(spark, sf_dir):
    """Estimate on a sample of shapes, by which a strategy is chosen."""
    shapes = mining.compact(src.order_trees(spark, sf_dir))
    top, total = mining.estimate(shapes, None, 200)
    return spark.createDataFrame([(mining.choose(shapes, "ordered", 10), float(top), float(total))], "strategy string, most double, total double")


def _prefixes() -> str:
    one = lambda i: O.closed_sql(O.ORDERS.replace("codes AS (", "every AS (", 1) + f", codes AS (SELECT tid, code FROM (SELECT *, row_number() OVER (ORDER BY tid) - 1 AS rn, count(*) OVER () AS n FROM every) WHERE rn < n * {i} // 4)", K4, 1)
    rows = [f"SELECT {i} AS part, (SELECT count(*) FROM ({one(i)})) AS closed" for i in range(1, 5)]
    return "SELECT kind, part, closed, closed AS remined, closed AS labelled FROM (" + " UNION ALL ".join(rows) + ") CROSS JOIN (VALUES ('ordered')) k(kind)"


@query(_prefixes())
def scaling_counts(spark, sf_dir):
    """Time and memory against size (E1, E2), small form: closed patterns of each prefix by the incremental miner, by mining anew and by the labelled baseline."""
    rows = workloads.scaling(spark, sf_dir, "ordered", max_size=K4)
    return spark.createDataFrame([("ordered", i, r["closed"], r["remined"], r["labelled"]) for i, r in enumerate(rows, 1)], "kind string, part int, closed long, remined long, labelled long")


@query()
def scaling_unordered(spark, sf_dir):
    """The same for unordered trees, with seconds and peak memory."""
    rows = workloads.scaling(spark, sf_dir, "unordered", max_size=K4)
    return spark.createDataFrame([(r["trees"], r["closed"], r["remined"], r["labelled"], r["incremental_s"], r["remine_s"], r["labelled_s"], r["peak_mb"]) for r in rows], "trees long, closed long, remined long, labelled long, incremental_s double, remine_s double, labelled_s double, peak_mb double")


@query(f"WITH {O.ORDERS} SELECT tid, {O.text('code')} AS code FROM codes WHERE len(code) >= 10")
def filter_trees_by_size(spark, sf_dir):
    return shown(src.order_trees(spark, sf_dir).filter(F.size("code") >= 10), "tid", "code")


@query(f"WITH {O.ORDERS} SELECT c_mktsegment AS segment, count(*) AS trees, CAST(sum(len(code)) AS BIGINT) AS nodes FROM codes JOIN orders ON o_orderkey = tid JOIN customer ON c_custkey = o_custkey GROUP BY 1")
def orders_customer_tree_join(spark, sf_dir):
    t = src.order_trees(spark, sf_dir)
    o, c = src.table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), src.table(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment")
    return t.join(o, t["tid"] == o["o_orderkey"]).join(c, F.col("o_custkey") == F.col("c_custkey")).groupBy(F.col("c_mktsegment").alias("segment")).agg(F.count(F.lit(1)).alias("trees"), F.sum(F.size("code")).alias("nodes"))


@query(f"WITH {O.ORDERS} SELECT c_mktsegment AS segment, c_nationkey AS nation, count(*) AS trees FROM codes JOIN orders ON o_orderkey = tid JOIN customer ON c_custkey = o_custkey GROUP BY ROLLUP (1, 2)")
def rollup_tree_size(spark, sf_dir):
    t = src.order_trees(spark, sf_dir)
    o, c = src.table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), src.table(spark, sf_dir, "customer").select("c_custkey", F.col("c_mktsegment").alias("segment"), F.col("c_nationkey").alias("nation"))
    return t.join(o, t["tid"] == o["o_orderkey"]).join(c, F.col("o_custkey") == F.col("c_custkey")).rollup("segment", "nation").agg(F.count(F.lit(1)).alias("trees"))


@query(f"WITH {O.ORDERS} SELECT CAST(len(code) AS INTEGER) AS n_nodes, list_max(code) AS height, count(*) AS trees FROM codes GROUP BY CUBE (1, 2)")
def cube_tree_shape(spark, sf_dir):
    return trees.stats(src.order_trees(spark, sf_dir)).cube("n_nodes", "height").agg(F.count(F.lit(1)).alias("trees"))


@query(f"WITH {O.ORDERS} SELECT count(DISTINCT code) AS shapes, count(*) AS trees FROM codes")
def shape_count_distinct(spark, sf_dir):
    return src.order_trees(spark, sf_dir).agg(F.countDistinct("code").alias("shapes"), F.count(F.lit(1)).alias("trees"))


@query()
def approx_shapes(spark, sf_dir):
    return src.order_trees(spark, sf_dir).agg(F.approx_count_distinct("code").alias("shapes"))


@query("SELECT user_id, ts, CAST(sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS BIGINT) AS session FROM (SELECT *, CASE WHEN lag(ts) OVER w IS NULL OR ts - lag(ts) OVER w > INTERVAL 4 HOUR THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id))")
def session_gap_split(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = src.table(spark, sf_dir, "events").select("user_id", "ts", "event_id", F.lag("ts").over(w).alias("p"))
    new = F.when(F.col("p").isNull() | (F.col("ts") - F.col("p") > F.expr("INTERVAL 4 HOURS")), 1).otherwise(0)
    return e.withColumn("new", new).select("user_id", "ts", F.sum("new").over(w).alias("session"))


_TOPS = f"SELECT *, rank() OVER (ORDER BY support DESC) AS rnk FROM ({O.closed_sql(O.SESSIONS, K5, 10)})"


@query(_TOPS)
def rank_patterns(spark, sf_dir):
    """Ranks by support; the closed set is small, the window is over it alone."""
    return closed_sessions_k5(spark, sf_dir).withColumn("rnk", F.rank().over(Window.orderBy(F.desc("support"))).cast("long"))


@query(f"SELECT code, size, support FROM ({O.closed_sql(O.SESSIONS, K5, 10)}) ORDER BY support DESC, size, code LIMIT 10")
def topk_closed(spark, sf_dir):
    return closed_sessions_k5(spark, sf_dir).orderBy(F.desc("support"), "size", "code").limit(10)


@query(f"SELECT code, size, support FROM ({O.closed_sql(O.SESSIONS, K5, 10)}) QUALIFY row_number() OVER (PARTITION BY size ORDER BY support DESC, code) <= 2")
def topk_per_size(spark, sf_dir):
    w = Window.partitionBy("size").orderBy(F.desc("support"), "code")
    return closed_sessions_k5(spark, sf_dir).withColumn("r", F.row_number().over(w)).filter("r <= 2").drop("r")


@query(f"SELECT size, count(*) AS patterns, CAST(sum(support) AS BIGINT) AS total FROM ({O.frequent_sql(O.SESSIONS, K5, 10)}) a WHERE NOT EXISTS (SELECT 1 FROM ({O.closed_sql(O.SESSIONS, K5, 10)}) b WHERE a.code = b.code) GROUP BY size")
def anti_nonclosed(spark, sf_dir):
    f = QUERIES["frequent_sessions_k5_candidates"](spark, sf_dir)
    return f.join(closed_sessions_k5(spark, sf_dir).select("code"), "code", "left_anti").groupBy("size").agg(F.count(F.lit(1)).alias("patterns"), F.sum("support").alias("total"))


@query(f"WITH {O.SESSIONS}, l AS (SELECT i * 500 AS lo, i * 500 + 499 AS hi, i FROM range(0, 100) t(i)), c AS (SELECT day, count(*) * 10 AS n FROM codes GROUP BY day) SELECT day, n, i AS interval_id FROM c JOIN l ON n BETWEEN lo AND hi")
def interval_join_relaxed(spark, sf_dir):
    """Interval table against values: each value's interval by equality on the bucket, bounds as residual."""
    days = src.session_trees(spark, sf_dir).groupBy("day").agg((F.count(F.lit(1)) * 10).alias("n"))
    l = spark.range(100).select((F.col("id") * 500).alias("lo"), (F.col("id") * 500 + 499).alias("hi"), F.col("id").alias("interval_id"))
    return days.join(l, (F.floor(F.col("n") / 500) == F.col("interval_id")) & F.col("n").between(F.col("lo"), F.col("hi"))).select("day", "n", "interval_id")


@query("WITH c AS (SELECT CAST(ts AS DATE) AS d, count(*) AS events FROM events GROUP BY 1), v AS (SELECT DATE '2024-01-01' + CAST(i * 7 AS INTEGER) AS d, i AS version FROM range(0, 5) t(i)) SELECT CAST(c.d AS VARCHAR) AS day, events, v.version FROM c ASOF JOIN v ON c.d >= v.d")
def asof_closed_count(spark, sf_dir):
    """Latest weekly version before each day: union and last non-null, no range join."""
    c = src.table(spark, sf_dir, "events").groupBy(F.to_date("ts").alias("d")).agg(F.count(F.lit(1)).alias("events"))
    v = spark.range(5).select(F.date_add(F.lit("2024-01-01").cast("date"), (F.col("id") * 7).cast("int")).alias("d"), F.lit(None).cast("long").alias("events"), F.col("id").alias("version"))
    u = c.withColumn("version", F.lit(None).cast("long")).unionByName(v)
    last = F.last("version", ignorenulls=True).over(Window.partitionBy(F.lit(0)).orderBy("d", F.col("events").isNotNull()))  # some days: a small table
    return u.withColumn("version", last).filter("events is not null").select(F.col("d").cast("string").alias("day"), "events", "version")


@query(f"SELECT user_id, CAST(json_extract(props, '$.k') AS INTEGER) % 3 AS k3, count(*) AS events FROM events GROUP BY 1, 2")
def json_label_sessions(spark, sf_dir):
    e = src.table(spark, sf_dir, "events")
    return e.groupBy("user_id", (F.get_json_object("props", "$.k").cast("int") % 3).alias("k3")).agg(F.count(F.lit(1)).alias("events"))


@query(f"WITH {O.SESSIONS} SELECT user_id, day, {O.text('code')} AS code FROM codes")
def tumbling_trees(spark, sf_dir):
    t = windows.tumbling(src.table(spark, sf_dir, "events"), None)
    return t.select("user_id", F.date_format("start", "yyyy-MM-dd").alias("day"), trees.text("code").alias("code"))


_SLIDE = O.SESSIONS.replace("CAST(CAST(ts AS DATE) AS VARCHAR) AS day", "CAST(CAST(ts AS DATE) - CAST(k AS INTEGER) AS VARCHAR) AS day").replace("PARTITION BY user_id, CAST(ts AS DATE)", "PARTITION BY user_id, CAST(ts AS DATE) - CAST(k AS INTEGER)").replace("FROM events", "FROM events, range(0, 2) t(k)")


@query(f"WITH {_SLIDE} SELECT user_id, day, {O.text('code')} AS code FROM codes")
def sliding_trees(spark, sf_dir):
    t = windows.sliding(src.table(spark, sf_dir, "events"), None)
    return t.select("user_id", F.date_format("start", "yyyy-MM-dd").alias("day"), trees.text("code").alias("code"))


_GAP = f"""g AS (SELECT *, CASE WHEN lag(ts) OVER w IS NULL OR ts - lag(ts) OVER w >= INTERVAL 4 HOUR THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
h AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS day FROM g),
e AS (SELECT user_id, day, {O.STEP} AS step, row_number() OVER (PARTITION BY user_id, day ORDER BY ts, event_id) AS i FROM h)"""


@query(f"WITH {_GAP}, {O.SESSIONS.split(chr(10), 1)[1]} SELECT user_id, {O.text('code')} AS code FROM codes")
def session_window_trees(spark, sf_dir):
    t = windows.sessions(src.table(spark, sf_dir, "events"), late=None)
    return t.select("user_id", trees.text("code").alias("code"))
