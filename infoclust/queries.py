"""Registered queries on the given tables, and the SQL that must give the same rows."""

from __future__ import annotations

import tempfile
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from infoclust import sources, streaming
from infoclust.baselines import anchors, links, propagation
from infoclust.baselines import entropy_sample as es
from infoclust.functions import js_of, loss_of, register, xlog2x
from infoclust.operators import agglomerate as ga
from infoclust.operators import encode, info, measures, values
from infoclust.operators.assign import assign, assign_many, inherit, nearest_rep
from infoclust.operators.summarize import ENTRY_BYTES, node_budget, summaries, summarize, tree_stats
from infoclust.operators.summary import from_long, singletons, to_long
from infoclust.plans import workloads
from infoclust.plans.pipeline import cluster, cost_model
from infoclust.storage import settled

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
ORDER_ATTRS = ["o_orderstatus", "o_orderpriority", "quarter"]
LINE_ATTRS = ["l_returnflag", "l_linestatus", "l_linenumber"]


def query(sql: str | None = None):
    def put(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return put


def r6(c):
    """Six decimals, and no negative zero."""
    return F.round(c, 6) + F.lit(0.0)


def h(x: str) -> str:
    return f"(CASE WHEN {x} > 0 THEN ({x}) * log2({x}) ELSE 0 END)"


def cost(a: str, b: str) -> str:
    return f"({h(f'({a}) + ({b})')} - {h(a)} - {h(b)})"


ORDERS = "o AS (SELECT o_orderkey AS tid, o_orderstatus, o_orderpriority, CAST(quarter(o_orderdate) AS VARCHAR) AS quarter FROM orders)"
CELLS = f"{ORDERS}, c AS (" + " UNION ALL ".join(f"SELECT tid, '{a}' AS attr, {a} AS val FROM o" for a in ORDER_ATTRS) + ")"
BY_PRIORITY = "g AS (SELECT tid, CASE o_orderpriority WHEN '1-URGENT' THEN 0 WHEN '2-HIGH' THEN 0 ELSE 1 END AS cid FROM o)"


def orders_rel(spark, d):
    return sources.orders_relation(spark, d)


def orders_enc(spark, d):
    return encode.qualify(orders_rel(spark, d), ORDER_ATTRS)


def orders_cells(spark, d):
    return encode.long_values(orders_rel(spark, d), ORDER_ATTRS)


def by_priority(spark, d):
    return orders_rel(spark, d).select("tid", F.when(F.col("o_orderpriority").isin("1-URGENT", "2-HIGH"), 0).otherwise(1).cast("long").alias("cid"))


def orders_distinct(spark, d):
    """The distinct tuples as weighted summaries."""
    return singletons(encode.collapse_identical(orders_enc(spark, d)), "cid")


def names_of(rel: DataFrame, attrs: list[str]) -> DataFrame:
    return encode.dictionary(rel, attrs).select("vid", "attr", "val")


# --- information measures -------------------------------------------------------------------------------------


@query(f"WITH {CELLS}, n AS (SELECT attr, val, count(*) AS n FROM c GROUP BY ALL) SELECT attr, round(log2(sum(n)) - sum({h('n')}) / sum(n), 6) + 0.0 AS h FROM n GROUP BY attr")
def entropy_by_attribute(spark, d):
    return info.entropy_by_attribute(orders_cells(spark, d)).select("attr", r6(F.col("h")).alias("h"))


def _entropy(columns: str, table: str = "lineitem") -> str:
    return f"(SELECT log2(sum(n)) - sum({h('n')}) / sum(n) FROM (SELECT count(*) AS n FROM {table} GROUP BY {columns}))"


@query(f"SELECT round({_entropy('l_returnflag, l_linestatus')} - {_entropy('l_linestatus')}, 6) + 0.0 AS h")
def cond_entropy_flag_status(spark, d):
    return info.cond_entropy(sources.load(spark, d, "lineitem"), ["l_returnflag"], ["l_linestatus"]).select(r6(F.col("h")).alias("h"))


@query(f"SELECT round({_entropy('l_returnflag')} + {_entropy('l_linestatus')} - {_entropy('l_returnflag, l_linestatus')}, 6) + 0.0 AS i")
def mutual_info_columns(spark, d):
    return info.mutual_info(sources.load(spark, d, "lineitem"), ["l_returnflag"], ["l_linestatus"]).select(r6(F.col("i")).alias("i"))


@query(f"SELECT round({_entropy('o_orderpriority', 'orders')} + {_entropy('o_orderstatus', 'orders')} - {_entropy('o_orderstatus, o_orderpriority', 'orders')}, 6) + 0.0 AS i, 0.0 AS gap")
def mutual_info_symmetric(spark, d):
    rel = orders_rel(spark, d)
    a = info.mutual_info(rel, ["o_orderstatus"], ["o_orderpriority"])
    b = info.mutual_info(rel, ["o_orderpriority"], ["o_orderstatus"]).withColumnRenamed("i", "j")
    return a.crossJoin(b).select(r6(F.col("i")).alias("i"), r6(F.abs(F.col("i") - F.col("j"))).alias("gap"))


@query(
    f"WITH {ORDERS}, p AS (SELECT quarter, o_orderpriority AS v, count(*) / sum(count(*)) OVER (PARTITION BY quarter) AS pv FROM o GROUP BY quarter, o_orderpriority), q AS (SELECT o_orderpriority AS v, count(*) / sum(count(*)) OVER () AS qv FROM o GROUP BY o_orderpriority)"
    " SELECT quarter, round(sum(pv * log2(pv / qv)), 6) + 0.0 AS kl FROM p JOIN q USING (v) GROUP BY quarter"
)
def kl_priority_quarters(spark, d):
    rel = orders_rel(spark, d)
    q = rel.groupBy("o_orderpriority").agg(F.count("*").alias("mass"))
    out = None
    for k in "1234":
        p = rel.where(F.col("quarter") == k).groupBy("o_orderpriority").agg(F.count("*").alias("mass"))
        own = info.kl(p, q, "o_orderpriority").select(F.lit(k).alias("quarter"), r6(F.col("kl")).alias("kl"))
        out = own if out is None else out.unionByName(own)
    return out


SEGMENTS = "x AS (SELECT c_mktsegment AS v, c_nationkey AS u, CAST(count(*) AS DOUBLE) AS m FROM customer GROUP BY ALL), w AS (SELECT v, sum(m) AS w FROM x GROUP BY v)"


@query(
    f"WITH {SEGMENTS}, s AS (SELECT a.v AS v1, b.v AS v2, sum({cost('a.m', 'b.m')}) AS s FROM x a JOIN x b ON a.u = b.u AND a.v < b.v GROUP BY ALL)"
    f" SELECT a.v AS v1, b.v AS v2, round(({cost('a.w', 'b.w')} - coalesce(s, 0)) / (a.w + b.w), 6) + 0.0 AS js FROM w a JOIN w b ON a.v < b.v LEFT JOIN s ON s.v1 = a.v AND s.v2 = b.v"
)
def js_segments(spark, d):
    rows = sources.load(spark, d, "customer").groupBy(F.col("c_mktsegment").alias("v"), F.col("c_nationkey").cast("string").alias("k")).agg(F.count("*").cast("double").alias("n"))
    per = rows.groupBy("v").agg(F.sum("n").alias("w"), F.map_from_entries(F.collect_list(F.struct("k", "n"))).alias("m"))
    per = per.withColumn("p", F.transform_values("m", lambda _, x: x / F.col("w")))
    a, b = per.select(F.col("v").alias("v1"), F.col("w").alias("wa"), F.col("p").alias("pa")), per.select(F.col("v").alias("v2"), F.col("w").alias("wb"), F.col("p").alias("pb"))
    return a.join(b, F.col("v1") < F.col("v2")).select("v1", "v2", r6(js_of(F.col("pa"), F.col("pb"), F.col("wa"), F.col("wb"))).alias("js"))


def _context(attr: str, others: list[str], table: str) -> str:
    return f"x AS (SELECT v, u, count(*) / {len(others)}.0 AS m FROM (" + " UNION ALL ".join(f"SELECT {attr} AS v, '{a}=' || {a} AS u FROM {table}" for a in others) + ") GROUP BY ALL), w AS (SELECT v, sum(m) AS w FROM x GROUP BY v)"


def _distances(columns: str = "v1, v2") -> str:
    return (
        f"s AS (SELECT a.v AS v1, b.v AS v2, sum({cost('a.m', 'b.m')}) AS s FROM x a JOIN x b ON a.u = b.u AND a.v < b.v GROUP BY ALL),"
        f" p AS (SELECT a.v AS v1, b.v AS v2, {cost('a.w', 'b.w')} - coalesce(s, 0) AS loss FROM w a JOIN w b ON a.v < b.v LEFT JOIN s ON s.v1 = a.v AND s.v2 = b.v)"
    )


@query(f"WITH {ORDERS}, {_context('o_orderpriority', ['o_orderstatus', 'quarter'], 'o')}, {_distances()} SELECT v1, v2, round(loss, 6) + 0.0 AS loss FROM p")
def value_distance(spark, d):
    ctx = values.value_context(orders_rel(spark, d), "o_orderpriority", ["o_orderstatus", "quarter"])
    return values.value_distance(ctx).select("v1", "v2", r6(F.col("loss")).alias("loss"))


MOVIES = [(1, "d1", "p", "c"), (2, "d2", "p", "c"), (3, "h", "q", "t"), (4, "h", "g", "t"), (5, "k", "g", "r"), (6, "k", "q", "r")]
MOVIE_ATTRS = ["director", "actor", "genre"]


def movies(spark):
    return spark.createDataFrame(MOVIES, "tid long, director string, actor string, genre string")


DISTINCT_ORDERS = f"t AS (SELECT min(tid) AS tid, {', '.join(ORDER_ATTRS)} FROM o GROUP BY {', '.join(ORDER_ATTRS)})"


def distinct_orders(spark, d):
    """The distinct tuples, each named by its least key."""
    return orders_rel(spark, d).groupBy(*ORDER_ATTRS).agg(F.min("tid").alias("tid"))


@query(
    f"WITH {ORDERS}, {DISTINCT_ORDERS}, c AS (" + " UNION ALL ".join(f"SELECT tid, '{a}=' || {a} AS v FROM t" for a in ORDER_ATTRS) + "),"
    " s AS (SELECT a.tid AS i, b.tid AS j, count(*) AS n FROM c a JOIN c b ON a.v = b.v AND a.tid < b.tid GROUP BY ALL)"
    " SELECT a.tid AS i, b.tid AS j, round((2 - coalesce(n, 0) * 2 / 3.0) / (SELECT count(*) FROM t), 6) + 0.0 AS loss, 0.0 AS gap FROM t a JOIN t b ON a.tid < b.tid LEFT JOIN s ON s.i = a.tid AND s.j = b.tid"
)
def loss_three_forms(spark, d):
    """Losses of the distinct orders by the divergence form; gap to the shared-value and the entropy form."""
    rel = settled(distinct_orders(spark, d), "distinct")
    n = rel.count()
    cells = encode.normalized_rows(rel, ORDER_ATTRS).select(F.col("tid").alias("cid"), F.concat_ws("=", "attr", "val").alias("vid"), F.col("p").alias("mass"))
    sparse = info.pairwise_loss(cells)
    maps = cells.groupBy("cid").agg(F.map_from_entries(F.collect_list(F.struct("vid", "mass"))).alias("m"))
    a, b = maps.toDF("i", "p"), maps.toDF("j", "q")
    one = F.lit(1.0)
    dense = a.join(b, F.col("i") < F.col("j")).select("i", "j", loss_of(F.col("p"), F.col("q"), one, one).alias("by_js"), F.map_values(F.map_zip_with("p", "q", lambda _, x, y: (F.coalesce(x, F.lit(0.0)) + F.coalesce(y, F.lit(0.0))) / 2)).alias("both"))
    from infoclust.functions import entropy_of

    dense = dense.withColumn("by_entropy", 2 * (entropy_of(F.col("both")) - F.log2(F.lit(3.0))))
    gap = F.greatest(F.abs(F.col("by_js") - F.col("loss")), F.abs(F.col("by_entropy") - F.col("loss")))
    return dense.join(sparse, ["i", "j"]).select("i", "j", r6(F.col("by_js") / n).alias("loss"), r6(gap).alias("gap"))


# --- encoding -------------------------------------------------------------------------------------------------


@query("SELECT attr, val, count(*) AS cnt FROM (" + " UNION ALL ".join(f"SELECT '{a}' AS attr, CAST({a} AS VARCHAR) AS val FROM lineitem" for a in LINE_ATTRS) + ") GROUP BY ALL")
def dictionary_lineitem(spark, d):
    rel = sources.as_relation(sources.load(spark, d, "lineitem"), LINE_ATTRS, "l_orderkey")
    return encode.dictionary(rel, LINE_ATTRS).select("attr", "val", "cnt")


@query(f"WITH {CELLS} SELECT tid, attr, val, round(1 / 3.0, 6) AS p FROM c")
def normalized_rows(spark, d):
    return encode.normalized_rows(orders_rel(spark, d), ORDER_ATTRS).withColumn("p", r6(F.col("p")))


BASKETS = "b AS (SELECT DISTINCT l_orderkey AS tid, p_brand AS item FROM lineitem JOIN part ON p_partkey = l_partkey), z AS (SELECT tid, count(*) AS d FROM b GROUP BY tid)"


@query(f"WITH {BASKETS} SELECT tid, item, round(1.0 / d, 6) + 0.0 AS p FROM b JOIN z USING (tid)")
def normalized_basket(spark, d):
    return encode.normalized_basket(sources.order_baskets(spark, d)).withColumn("p", r6(F.col("p")))


@query(f"WITH {ORDERS} SELECT min(tid) AS cid, count(*) AS n FROM o GROUP BY {', '.join(ORDER_ATTRS)}")
def collapse_identical(spark, d):
    return encode.collapse_identical(orders_enc(spark, d)).select("cid", "n")


@query(
    "WITH f AS (SELECT doc_id, CASE WHEN length(text) >= 40 THEN CASE WHEN contains(text, '@') THEN 'y' ELSE 'n' END END AS at_, CASE WHEN length(text) >= 40 THEN CASE WHEN regexp_matches(text, '[0-9]') THEN 'y' ELSE 'n' END END AS digits,"
    " CASE WHEN length(text) >= 40 THEN CASE WHEN regexp_matches(text, '\\p{Lu}{4}') THEN 'y' ELSE 'n' END END AS capitals, quality FROM documents JOIN labels USING (doc_id))"
    " SELECT attr, val, count(*) AS n, CAST(sum(quality) AS BIGINT) AS good FROM (SELECT 'at' AS attr, coalesce(at_, '∅') AS val, quality FROM f UNION ALL SELECT 'digits', coalesce(digits, '∅'), quality FROM f UNION ALL SELECT 'capitals', coalesce(capitals, '∅'), quality FROM f) GROUP BY ALL"
)
def missing_as_value(spark, d):
    rows = sources.text_flags(sources.load(spark, d, "documents"), sources.load(spark, d, "labels"))
    rel = sources.as_relation(rows, ["at", "digits", "capitals"], "doc_id", "quality")
    cells = rel.select("label", F.explode(F.array(*[F.struct(F.lit(a).alias("attr"), F.col(a).alias("val")) for a in ("at", "digits", "capitals")])).alias("c"))
    return cells.groupBy("c.attr", "c.val").agg(F.count("*").alias("n"), F.sum(F.col("label").cast("long")).alias("good"))


@query("SELECT CASE WHEN l_extendedprice >= 50000 THEN '2' WHEN l_extendedprice >= 20000 THEN '1' WHEN l_extendedprice >= 0 THEN '0' ELSE '-1' END AS bucket, count(*) AS n FROM lineitem GROUP BY ALL")
def bucketize_price(spark, d):
    return sources.load(spark, d, "lineitem").groupBy(sources.bucketize(F.col("l_extendedprice"), [0, 20000, 50000]).alias("bucket")).agg(F.count("*").alias("n"))


SENTENCES = (
    "s0 AS (SELECT doc_id, lang, unnest(string_split_regex(lower(text), '[.\\n]')) AS sentence FROM documents WHERE lang IN ('en', 'fr')),"
    " s1 AS (SELECT doc_id, lang, [x FOR x IN string_split_regex(sentence, '[^\\p{L}]+') IF x <> ''] AS w FROM s0), s AS (SELECT doc_id, lang, w[1] AS w1, w[2] AS w2, w[3] AS w3, w[-1] AS w4 FROM s1 WHERE len(w) >= 4)"
)


@query(f"WITH {SENTENCES} SELECT w1, w2, w3, w4, lang, count(*) AS n FROM s GROUP BY ALL")
def sentence_tuples(spark, d):
    return sources.sentence_tuples(sources.load(spark, d, "documents")).groupBy("w1", "w2", "w3", "w4", "lang").agg(F.count("*").alias("n"))


@query(f"WITH {SENTENCES} SELECT w1, count(*) AS n FROM s GROUP BY w1 HAVING count(*) >= 10")
def min_support_values(spark, d):
    return sources.min_support(sources.sentence_tuples(sources.load(spark, d, "documents")), "w1", 10).groupBy("w1").agg(F.count("*").alias("n"))


@query("SELECT coalesce(nullif(o_orderstatus, 'F'), o_orderpriority) AS v, count(*) AS n FROM orders GROUP BY ALL")
def copy_if_null(spark, d):
    rows = sources.load(spark, d, "orders").select(F.nullif(F.col("o_orderstatus"), F.lit("F")).alias("v"), "o_orderpriority")
    return sources.copy_if_null(rows, "v", "o_orderpriority").groupBy("v").agg(F.count("*").alias("n"))


# --- information of a relation --------------------------------------------------------------------------------

MEAN_H = f"(SELECT avg(h) FROM (SELECT attr, log2(sum(n)) - sum({h('n')}) / sum(n) AS h FROM (SELECT attr, val, count(*) AS n FROM c GROUP BY ALL) GROUP BY attr))"


@query(f"WITH {CELLS} SELECT round({MEAN_H}, 6) AS i, CAST((SELECT count(*) FROM o) AS DOUBLE) AS n")
def total_information(spark, d):
    return info.total_information(orders_enc(spark, d)).select(r6(F.col("i")).alias("i"), "n")


@query(f"WITH {BASKETS}, v AS (SELECT item, sum(1.0 / d) AS m FROM b JOIN z USING (tid) GROUP BY item) SELECT round((SELECT log2(sum(m)) - sum({h('m')}) / sum(m) FROM v) - (SELECT avg(log2(d)) FROM z), 6) + 0.0 AS i FROM (SELECT 1)")
def total_information_basket(spark, d):
    baskets = sources.order_baskets(spark, d)
    return info.total_information(encode.qualify_baskets(baskets)).select(r6(F.col("i")).alias("i"))


@query(f"WITH {CELLS}, n AS (SELECT attr, val, count(*) AS n FROM c GROUP BY ALL) SELECT attr, round((log2(sum(n)) - sum({h('n')}) / sum(n)) / 3, 6) + 0.0 AS part FROM n GROUP BY attr")
def per_attribute_information(spark, d):
    return info.entropy_by_attribute(orders_cells(spark, d)).select("attr", r6(F.col("h") / 3).alias("part"))


@query(f"WITH {CELLS} SELECT CAST(phi AS DOUBLE) AS phi, round(phi * {MEAN_H}, 6) AS tau FROM (VALUES (0.0), (0.25), (0.5), (1.0), (1.5)) p(phi)")
def threshold_phi(spark, d):
    i = info.total_information(orders_enc(spark, d))
    return spark.createDataFrame([(x,) for x in (0.0, 0.25, 0.5, 1.0, 1.5)], "phi double").crossJoin(i).select("phi", F.round(F.col("phi") * F.col("i"), 6).alias("tau"))


@query()
def sample_information(spark, d):
    """I(A;T) from a tenth of the tuples, and from all."""
    enc = orders_enc(spark, d)
    return info.total_information(info.sampled(enc, 10)).select(F.lit("tenth").alias("of"), r6(F.col("i")).alias("i"), "n").unionByName(info.total_information(enc).select(F.lit("all").alias("of"), r6(F.col("i")).alias("i"), "n"))


GROUPED = f"{CELLS}, {BY_PRIORITY}, k AS (SELECT cid, attr, val, count(*) / 3.0 AS m FROM c JOIN g USING (tid) GROUP BY ALL)"
KEPT = f"((SELECT sum({h('m')}) FROM k) - (SELECT sum({h('m')}) FROM (SELECT sum(m) AS m FROM k GROUP BY cid)) - (SELECT sum({h('m')}) FROM (SELECT sum(m) AS m FROM k GROUP BY attr, val)) + (SELECT {h('sum(m)')} FROM k)) / (SELECT sum(m) FROM k)"


@query(f"WITH {GROUPED} SELECT round({MEAN_H} - {KEPT}, 6) + 0.0 AS d")
def avg_kl_objective(spark, d):
    return info.avg_kl(orders_enc(spark, d), by_priority(spark, d)).select(r6(F.col("d")).alias("d"))


@query(f"WITH {GROUPED} SELECT round({MEAN_H}, 6) AS info, round({KEPT}, 6) AS kept, round({MEAN_H} - {KEPT}, 6) AS loss, round(100 * ({MEAN_H} - {KEPT}) / {MEAN_H}, 6) AS loss_pct")
def info_loss(spark, d):
    return measures.info_loss(orders_enc(spark, d), by_priority(spark, d)).select(*[r6(F.col(c)).alias(c) for c in ("info", "kept", "loss", "loss_pct")])


@query(
    f"WITH {GROUPED}, n AS (SELECT cid, attr, val, 3 * m AS n FROM k), z AS (SELECT cid, count(*) AS z FROM g GROUP BY cid), t AS (SELECT count(*) AS t FROM g)"
    " SELECT round((SELECT sum(n * n / z) FROM n JOIN z USING (cid)) / t - (SELECT sum(n * n) FROM (SELECT sum(n) AS n FROM n GROUP BY attr, val)) / (CAST(t AS DOUBLE) * t), 6) + 0.0 AS cu FROM t"
)
def category_utility(spark, d):
    return measures.category_utility(orders_cells(spark, d), by_priority(spark, d)).select(r6(F.col("cu")).alias("cu"))


@query(f"WITH {GROUPED} SELECT CAST(cid AS BIGINT) AS cid, attr, val, round(m, 6) + 0.0 AS mass FROM k")
def merge_summaries(spark, d):
    rel = orders_rel(spark, d)
    enc = encode.qualify(rel, ORDER_ATTRS)
    from infoclust.operators.summary import merge_many

    cells = encode.long_mass(enc).withColumnRenamed("tid", "cid")
    merged = merge_many(cells, by_priority(spark, d).toDF("cid", "parent"))
    return merged.join(names_of(rel, ORDER_ATTRS), "vid").select("cid", "attr", "val", r6(F.col("mass")).alias("mass"))


@query(f"WITH {GROUPED}, n AS (SELECT cid, attr, 3 * sum(m) AS z, sum({h('3 * m')}) AS x FROM k GROUP BY ALL) SELECT round(sum({h('z')} - x) / (SELECT count(*) FROM g), 6) + 0.0 AS e FROM n")
def expected_entropy(spark, d):
    return es.expected_entropy(orders_cells(spark, d), by_priority(spark, d)).select(r6(F.col("e")).alias("e"))


# --- summary trees --------------------------------------------------------------------------------------------


@query(f"WITH {CELLS}, v AS (SELECT count(*) AS v FROM (SELECT DISTINCT attr, val FROM c)) SELECT space, branching, CAST(greatest(1, space // (16 * v * branching)) AS BIGINT) AS nodes FROM (VALUES (65536, 4), (1048576, 4), (1048576, 8)) t(space, branching), v")
def node_budgets(spark, d):
    """Nodes that a space holds when an entry has room for every value of the orders."""
    size = ENTRY_BYTES * max(1, encode.dictionary(orders_rel(spark, d), ORDER_ATTRS).count())
    return spark.createDataFrame([(s, b, node_budget(s, size, b)) for s, b in ((65536, 4), (1048576, 4), (1048576, 8))], "space int, branching int, nodes long")


@query(f"WITH {CELLS} SELECT attr, val, round(count(*) / 3.0, 6) + 0.0 AS mass FROM c GROUP BY ALL")
def tree_leaves_mass(spark, d):
    """Column totals of the leaves of a space-bounded summary are those of the relation."""
    rel = orders_rel(spark, d)
    leaves = summaries(summarize(encode.qualify(rel, ORDER_ATTRS), mode="space", space="4KB", partitions=4))
    return to_long(leaves).groupBy("vid").agg(F.sum("mass").alias("mass")).join(names_of(rel, ORDER_ATTRS), "vid").select("attr", "val", r6(F.col("mass")).alias("mass"))


@query(f"WITH {ORDERS} SELECT CAST(count(*) AS DOUBLE) AS w FROM o GROUP BY {', '.join(ORDER_ATTRS)}")
def tree_phi_zero(spark, d):
    """At phi = 0 the leaves are the distinct tuples with their counts."""
    return summarize(encode.qualify(orders_rel(spark, d), ORDER_ATTRS), mode="loss", phi=0.0, partitions=4).select("w")


@query("SELECT true AS within, CAST(count(*) AS DOUBLE) AS n FROM orders")
def tree_loss_bound(spark, d):
    """No tuple was absorbed at more than tau."""
    enc = orders_enc(spark, d)
    tau = info.loss_threshold(enc, 0.75)
    leaves = summarize(enc, mode="loss", tau=tau, partitions=1, parallel=False, block=True)
    top = tree_stats(leaves).where("name = 'max_loss'").select("value")
    return leaves.agg(F.sum("w").alias("n")).crossJoin(top).select((F.col("value") <= tau + 1e-6).alias("within"), "n")


@query("SELECT true AS within, CAST(count(*) AS DOUBLE) AS n FROM orders")
def tree_space_bound(spark, d):
    """The tree keeps to its node budget. Identical orders go in once, with their weight."""
    enc = encode.collapse_identical(orders_enc(spark, d)).select(F.col("cid").alias("tid"), "vids", "w")
    leaves = summarize(enc, mode="space", space=4096, entry_bytes=64, partitions=1, parallel=False)
    nodes = tree_stats(leaves).where("name = 'nodes'").select("value")
    return leaves.agg(F.sum("w").alias("n")).crossJoin(nodes).select((F.col("value") <= node_budget(4096, 64, 4)).alias("within"), "n")


@query()
def tree_statistics(spark, d):
    return tree_stats(summarize(orders_enc(spark, d), mode="space", space="4KB", partitions=4))


# --- agglomeration --------------------------------------------------------------------------------------------


def greedy_sql(start: str, last: str) -> str:
    """The whole merge loop: start defines x(cid, v, mass); each round merges the cheapest pair."""
    return (
        f"WITH RECURSIVE {start}, r AS (SELECT 0 AS step, cid, v, CAST(mass AS DOUBLE) AS mass, CAST(NULL AS BIGINT) AS i, CAST(NULL AS BIGINT) AS j, CAST(0 AS DOUBLE) AS loss FROM x UNION ALL"
        f" (WITH w AS (SELECT cid, sum(mass) AS w FROM r GROUP BY cid), s AS (SELECT a.cid AS i, b.cid AS j, sum({cost('a.mass', 'b.mass')}) AS s FROM r a JOIN r b ON a.v = b.v AND a.cid < b.cid GROUP BY ALL),"
        f" p AS (SELECT a.cid AS i, b.cid AS j, round({cost('a.w', 'b.w')} - coalesce(s, 0), 6) AS loss FROM w a JOIN w b ON a.cid < b.cid LEFT JOIN s ON s.i = a.cid AND s.j = b.cid ORDER BY loss, i, j LIMIT 1)"
        " SELECT step + 1, CASE WHEN r.cid = p.j THEN p.i ELSE r.cid END AS cid, v, sum(mass), p.i, p.j, p.loss FROM r, p GROUP BY ALL))"
        f" {last}"
    )


START_ORDERS = f"{ORDERS}, q AS (SELECT min(tid) AS cid, count(*) AS n, {', '.join(ORDER_ATTRS)} FROM o GROUP BY {', '.join(ORDER_ATTRS)}), x AS (" + " UNION ALL ".join(f"SELECT cid, '{a}=' || {a} AS v, n / 3.0 AS mass FROM q" for a in ORDER_ATTRS) + ")"
LOG = "SELECT step, i AS \"left\", j AS \"right\", round(loss, 4) + 0.0 AS loss FROM (SELECT DISTINCT step, i, j, loss FROM r WHERE step > 0)"


def _log(merges):
    return merges.select("step", "left", "right", (F.round("loss", 4) + 0.0).alias("loss"))


@query(greedy_sql(START_ORDERS, LOG))
def agglomerate_priority(spark, d):
    return _log(ga.agglomerate(orders_distinct(spark, d)))


def _start_values(attr: str, others: list[str], table: str, before: str = "") -> str:
    return f"{before}{_context(attr, others, table).replace('x AS', 'y AS', 1).replace('FROM x', 'FROM y')}, nm AS (SELECT v, row_number() OVER (ORDER BY v) - 1 AS cid FROM w), x AS (SELECT cid, u AS v, m AS mass FROM y JOIN nm USING (v))"


STAR = "st AS (SELECT p_brand, p_type, c_mktsegment, n_name, o_orderpriority FROM lineitem JOIN orders ON o_orderkey = l_orderkey JOIN part ON p_partkey = l_partkey JOIN customer ON c_custkey = o_custkey JOIN nation ON n_nationkey = c_nationkey)"


def _value_rows(df, attr, others):
    return from_long(values.numbered(values.value_context(df, attr, others))[0])


@query(greedy_sql(_start_values("p_brand", ["p_type", "c_mktsegment", "n_name", "o_orderpriority"], "st", STAR + ", "), LOG))
def agglomerate_brands(spark, d):
    return _log(ga.agglomerate(_value_rows(sources.star(spark, d), "p_brand", ["p_type", "c_mktsegment", "n_name", "o_orderpriority"])))


@query(greedy_sql(_start_values("n_name", ["p_type", "c_mktsegment", "o_orderpriority"], "st", STAR + ", "), LOG))
def agglomerate_nations(spark, d):
    return _log(ga.agglomerate(_value_rows(sources.star(spark, d), "n_name", ["p_type", "c_mktsegment", "o_orderpriority"])))


@query(greedy_sql(_start_values("o_orderpriority", ["o_orderstatus", "quarter"], "o", ORDERS + ", "), LOG))
def agglomerate_by_rounds(spark, d):
    """The engine that joins and takes a minimum each round gives the same log."""
    return _log(ga.agglomerate(_value_rows(orders_rel(spark, d), "o_orderpriority", ["o_orderstatus", "quarter"]), engine="spark"))


UP = "up AS (SELECT DISTINCT cid AS leaf, 0 AS hop, 0 AS step, cid FROM x UNION ALL SELECT up.leaf, up.hop + 1, l.step, l.i FROM up JOIN l ON l.j = up.cid)"


@query(greedy_sql(START_ORDERS, f", l AS (SELECT DISTINCT step, i, j FROM r WHERE step > 0), {UP} SELECT leaf, hop, step, cid FROM up"))
def cluster_ancestry(spark, d):
    """Every leaf's way through the merge log, by a recursive query."""
    rows = orders_distinct(spark, d)
    return ga.ancestry(rows, ga.agglomerate(rows))


BASKETS = "b AS (SELECT DISTINCT l_orderkey AS t, p_brand AS i FROM lineitem JOIN part ON p_partkey = l_partkey), z AS (SELECT t, count(*) AS z FROM b GROUP BY t)"
ITEMS = f"{BASKETS}, y AS (SELECT a.i AS v, c.i AS u, sum(1.0 / (z - 1)) AS m FROM b a JOIN b c ON a.t = c.t AND a.i <> c.i JOIN z ON z.t = a.t GROUP BY ALL), nm AS (SELECT v, row_number() OVER (ORDER BY v) - 1 AS cid FROM (SELECT DISTINCT v FROM y)), x AS (SELECT cid, u AS v, m AS mass FROM y JOIN nm USING (v))"


@query(greedy_sql(ITEMS, LOG))
def agglomerate_basket_brands(spark, d):
    """Brands by the brands that they share baskets with."""
    return _log(ga.agglomerate(from_long(values.numbered(values.item_context(sources.order_baskets(spark, d)))[0])))


@query()
def baskets_clustered(spark, d):
    """The baskets themselves, through the three phases: size of each cluster."""
    asg, _ = cluster(encode.qualify_baskets(sources.order_baskets(spark, d)), 5, mode="space", space="256KB")
    return asg.groupBy("cid").agg(F.count("*").alias("n"))


@query("WITH t AS (SELECT list_sort(list_distinct(list_filter(regexp_split_to_array(text, '[^\\p{L}]+'), lambda x: x <> ''))) AS s FROM documents) SELECT count(*) AS sets, CAST(sum(n) AS BIGINT) AS docs, CAST(0 AS BIGINT) AS split FROM (SELECT s, count(*) AS n FROM t WHERE len(s) > 0 GROUP BY s HAVING count(*) > 1)")
def copies_share_cluster(spark, d):
    """Documents with equal sets of words, as baskets through the three phases: how many sets have several documents, and how
    many of these sets are split over clusters (none may be)."""
    docs = sources.load(spark, d, "documents").select(F.col("doc_id").alias("tid"), F.filter(F.split("text", r"[^\p{L}]+"), lambda x: x != "").alias("items"))
    enc = settled(encode.qualify_baskets(docs), "baskets")  # texts are cut into words once
    asg, _ = cluster(enc, 5, mode="space", space="256KB")
    sets = enc.select("tid", F.array_sort("vids").alias("s")).join(asg.select("tid", "cid"), "tid").groupBy("s").agg(F.count("*").alias("n"), (F.min("cid") != F.max("cid")).alias("apart")).where("n > 1")
    return sets.agg(F.count("*").alias("sets"), F.sum("n").alias("docs"), F.coalesce(F.sum(F.when(F.col("apart"), 1).otherwise(0)), F.lit(0)).alias("split"))


SIZES = "(SELECT step, cid, round(sum(mass), 6) + 0.0 AS w FROM r GROUP BY ALL)"


@query(greedy_sql(START_ORDERS, f"SELECT CAST((SELECT count(DISTINCT cid) FROM x) - step AS INTEGER) AS k, cid, w FROM {SIZES} WHERE (SELECT count(DISTINCT cid) FROM x) - step IN (2, 3, 5, 10)"))
def cut_levels(spark, d):
    rows = orders_distinct(spark, d)
    cuts = ga.cut_many(rows, ga.agglomerate(rows), [2, 3, 5, 10])
    return cuts.join(rows.select(F.col("cid").alias("leaf"), "w"), "leaf").groupBy("k", "cid").agg(r6(F.sum("w")).alias("w"))


@query(greedy_sql(START_ORDERS, "SELECT CAST((SELECT count(DISTINCT cid) FROM x) - step AS INTEGER) AS k, round(loss / (SELECT sum(mass) FROM x), 6) + 0.0 AS loss, round(sum(loss) OVER (ORDER BY step) / (SELECT sum(mass) FROM x), 5) + 0.0 AS cum FROM (SELECT DISTINCT step, loss FROM r WHERE step > 0)"))
def k_profile(spark, d):
    rows = orders_distinct(spark, d)
    n, i = info.total_information(orders_enc(spark, d)).select("n", "i").first()
    return ga.k_profile(ga.agglomerate(rows), i, n).select("k", r6(F.col("loss")).alias("loss"), (F.round(i - F.col("info"), 5) + 0.0).alias("cum"))


@query("SELECT CAST(0 AS BIGINT) AS violations")
def monotone_information(spark, d):
    return ga.check_monotone(ga.agglomerate(orders_distinct(spark, d))).agg(F.count("*").alias("violations"))


@query(greedy_sql(START_ORDERS, "SELECT cid, v, round(mass, 6) + 0.0 AS mass FROM r WHERE (SELECT count(DISTINCT cid) FROM x) - step = 3"))
def representatives_k(spark, d):
    rel = orders_rel(spark, d)
    rows = orders_distinct(spark, d)
    reps = ga.representatives(rows, ga.cut(rows, ga.agglomerate(rows), 3))
    return reps.join(names_of(rel, ORDER_ATTRS), "vid").select("cid", F.concat_ws("=", "attr", "val").alias("v"), r6(F.col("mass")).alias("mass"))


# --- assignment -----------------------------------------------------------------------------------------------


def _assign_sql(reps: str, tuples: str) -> str:
    """Tuples tt(tid, v) with three values each and weight 1, representatives rp(cid, v, mass)."""
    third = "(1 / 3.0)"
    return (
        f"{tuples}, {reps}, rw AS (SELECT cid, sum(mass) AS w FROM rp GROUP BY cid), sh AS (SELECT tid, cid, sum({cost('mass', third)}) AS s FROM tt JOIN rp USING (v) GROUP BY ALL),"
        f" ls AS (SELECT t.tid, rw.cid, round({cost('w', '1.0')} - coalesce(s, 0), 9) AS loss FROM (SELECT DISTINCT tid FROM tt) t CROSS JOIN rw LEFT JOIN sh ON sh.tid = t.tid AND sh.cid = rw.cid),"
        " asg AS (SELECT tid, cid, loss FROM ls QUALIFY row_number() OVER (PARTITION BY tid ORDER BY loss, cid) = 1)"
    )


REPS = f"rp AS (SELECT CAST(cid AS BIGINT) AS cid, attr || '=' || val AS v, m AS mass FROM k)"
TUPLES = "tt AS (SELECT tid, attr || '=' || val AS v FROM c)"


def _priority_reps(spark, d):
    return encode.long_mass(orders_enc(spark, d)).join(by_priority(spark, d), "tid").groupBy("cid", "vid").agg(F.sum("mass").alias("mass"))


@query(f"WITH {GROUPED}, {_assign_sql(REPS, TUPLES)} SELECT cid, count(*) AS n, round(sum(loss), 3) + 0.0 AS loss FROM asg GROUP BY cid")
def assign_orders(spark, d):
    return assign(orders_enc(spark, d), _priority_reps(spark, d)).groupBy("cid").agg(F.count("*").alias("n"), (F.round(F.sum("loss"), 3) + 0.0).alias("loss"))


@query(f"WITH {GROUPED}, {_assign_sql(REPS, TUPLES)} SELECT cid, count(*) AS n, round(sum(loss), 3) + 0.0 AS loss FROM asg GROUP BY cid")
def assign_by_join(spark, d):
    return assign(orders_enc(spark, d), _priority_reps(spark, d), "shuffle").groupBy("cid").agg(F.count("*").alias("n"), (F.round(F.sum("loss"), 3) + 0.0).alias("loss"))


@query(ORACLES["assign_orders"])
def assign_by_function(spark, d):
    """The pandas function in a projection gives the same."""
    own = nearest_rep(_priority_reps(spark, d))
    return orders_enc(spark, d).select(own("vids").alias("b")).groupBy("b.cid").agg(F.count("*").alias("n"), (F.round(F.sum("b.loss"), 3) + 0.0).alias("loss"))


EXACT_REPS = "rp AS (SELECT cid, v, mass FROM r WHERE (SELECT count(DISTINCT cid) FROM x) - step = 3)"


@query(greedy_sql(START_ORDERS, f", {_assign_sql(EXACT_REPS, 'tt AS (' + ' UNION ALL '.join(f'SELECT tid, {chr(39)}{a}={chr(39)} || {a} AS v FROM o' for a in ORDER_ATTRS) + ')')} SELECT cid, count(*) AS n FROM asg GROUP BY cid"))
def pipeline_exact_orders(spark, d):
    """Collapse, agglomerate, cut at three, assign all tuples."""
    asg, _ = cluster(orders_enc(spark, d), 3, mode="exact")
    return asg.groupBy("cid").agg(F.count("*").alias("n"))


@query()
def pipeline_space(spark, d):
    rel = orders_rel(spark, d)
    enc = encode.qualify(rel, ORDER_ATTRS)
    asg, _ = cluster(enc, 3, mode="space", space="8KB", partitions=4)
    return measures.info_loss(enc, asg)


@query()
def pipeline_loss(spark, d):
    enc = orders_enc(spark, d)
    asg, _ = cluster(enc, 3, mode="loss", phi=0.5, partitions=4)
    return measures.info_loss(enc, asg)


@query()
def assign_many_k(spark, d):
    """IL at several sizes from one merge log."""
    enc = orders_enc(spark, d)
    asg, _ = cluster(enc, [2, 3, 5], mode="exact")
    out = None
    for k in (2, 3, 5):
        own = measures.info_loss(enc, asg.where(F.col("k") == k)).select(F.lit(k).alias("k"), "loss_pct")
        out = own if out is None else out.unionByName(own)
    return out


@query()
def assign_ablation(spark, d):
    return workloads.ablation(workloads.planted(spark, 5000), 5, mode="loss", phi=0.75, partitions=4)


# --- values ---------------------------------------------------------------------------------------------------


@query(f"WITH {ORDERS} SELECT v, attr, val, round(count(*) / 2.0, 6) AS mass FROM (SELECT o_orderpriority AS v, 'o_orderstatus' AS attr, o_orderstatus AS val FROM o UNION ALL SELECT o_orderpriority, 'quarter', quarter FROM o) GROUP BY ALL")
def value_context(spark, d):
    return values.value_context(orders_rel(spark, d), "o_orderpriority", ["o_orderstatus", "quarter"]).withColumn("mass", r6(F.col("mass")))


@query(
    f"WITH {STAR}, {_context('n_name', ['p_type', 'c_mktsegment', 'o_orderpriority'], 'st')}, {_distances()}, b AS (SELECT v1 AS v, v2 AS other, loss FROM p UNION ALL SELECT v2, v1, loss FROM p)"
    " SELECT v, CAST(rk AS INTEGER) AS rank, other, round(loss, 4) + 0.0 AS loss FROM (SELECT *, row_number() OVER (PARTITION BY v ORDER BY round(loss, 9), other) AS rk FROM b) WHERE rk <= 3"
)
def value_nearest(spark, d):
    ctx = values.value_context(sources.star(spark, d), "n_name", ["p_type", "c_mktsegment", "o_orderpriority"])
    return values.nearest_values(ctx, 3).select("v", "rank", "other", (F.round("loss", 4) + 0.0).alias("loss"))


@query(ORACLES["value_nearest"])
def value_nearest_lateral(spark, d):
    ctx = values.value_context(sources.star(spark, d), "n_name", ["p_type", "c_mktsegment", "o_orderpriority"])
    return values.nearest_values(ctx, 3, "lateral").select("v", "rank", "other", (F.round("loss", 4) + 0.0).alias("loss"))


@query()
def value_cluster(spark, d):
    return values.cluster_values(orders_rel(spark, d), "o_orderpriority", ["o_orderstatus", "quarter"], 2).orderBy("v")


VALUE_LOSSES = [f"d{k} AS (WITH {_context(a, [x for x in ORDER_ATTRS if x != a], 'o')}, {_distances()} SELECT v1, v2, loss FROM p)" for k, a in enumerate(ORDER_ATTRS)]


@query(
    f"WITH {ORDERS}, {DISTINCT_ORDERS}, {', '.join(VALUE_LOSSES)} SELECT a.tid AS t1, b.tid AS t2, round({' + '.join(f'coalesce(d{k}.loss, 0)' for k in range(3))}, 4) + 0.0 AS distance FROM t a JOIN t b ON a.tid < b.tid "
    + " ".join(f"LEFT JOIN d{k} ON d{k}.v1 = least(a.{a}, b.{a}) AND d{k}.v2 = greatest(a.{a}, b.{a})" for k, a in enumerate(ORDER_ATTRS))
)
def tuple_distance_by_values(spark, d):
    """Distances of the distinct orders, by the contexts that values have in all orders."""
    found = values.tuple_distance_by_values(orders_rel(spark, d), ORDER_ATTRS, "tid", distinct_orders(spark, d))
    return found.select("t1", "t2", (F.round("distance", 4) + 0.0).alias("distance"))


@query("SELECT CASE WHEN o_orderpriority < '3' THEN '0' ELSE '1' END AS o_orderpriority, o_orderstatus, count(*) AS n FROM orders GROUP BY ALL")
def replace_values(spark, d):
    rel = orders_rel(spark, d)
    groups = rel.select(F.col("o_orderpriority").alias("v")).distinct().withColumn("cid", F.when(F.col("v") < "3", 0).otherwise(1))
    return values.replace_values(rel, {"o_orderpriority": groups}).groupBy("o_orderpriority", "o_orderstatus").agg(F.count("*").alias("n"))


@query(f"WITH {SENTENCES}, g AS (SELECT w1, count(*) FILTER (lang = 'en') >= count(*) FILTER (lang = 'fr') AS e FROM s GROUP BY w1) SELECT CAST(e AS BIGINT) AS cid, lang, count(*) AS n FROM s JOIN g USING (w1) GROUP BY ALL")
def cluster_cross_table(spark, d):
    rows = sources.sentence_tuples(sources.load(spark, d, "documents"))
    per = rows.groupBy(F.col("w1").alias("v")).agg(F.sum(F.when(F.col("lang") == "en", 1).otherwise(-1)).alias("e"))
    return values.cluster_cross_table(rows, "w1", per.select("v", (F.col("e") >= 0).cast("long").alias("cid")), "lang")


@query("SELECT CAST(0 AS BIGINT) AS pairs")
def value_cooccurrence(spark, d):
    return values.cooccurrence(orders_rel(spark, d), "o_orderpriority", "tid").agg(F.count("*").alias("pairs"))


# --- baselines ------------------------------------------------------------------------------------------------

LINKED = f"{START_ORDERS}, s AS (SELECT a.cid AS t1, b.cid AS t2, count(*) AS c FROM x a JOIN x b ON a.v = b.v AND a.cid < b.cid GROUP BY ALL), j AS (SELECT t1, t2, c / (6.0 - c) AS s FROM s)"


def _distinct_enc(spark, d):
    return encode.collapse_identical(orders_enc(spark, d)).select(F.col("cid").alias("tid"), "vids", F.lit(1.0).alias("w"))


@query(f"WITH {LINKED} SELECT t1, t2, round(s, 6) + 0.0 AS s FROM j")
def jaccard_pairs(spark, d):
    return links.jaccard(_distinct_enc(spark, d)).withColumn("s", r6(F.col("s")))


@query(f"WITH {LINKED} SELECT t1, t2, CAST(1 AS BIGINT) AS n FROM j WHERE s > 0.4")
def link_graph_pair(spark, d):
    return links.link_graph(_distinct_enc(spark, d), 0.4)


@query(f"WITH {LINKED}, n AS (SELECT t1 AS t, t2 AS m FROM j WHERE s >= 0.4 UNION ALL SELECT t2, t1 FROM j WHERE s >= 0.4 UNION ALL SELECT DISTINCT cid, cid FROM x) SELECT a.t AS t1, b.t AS t2, count(*) AS n FROM n a JOIN n b ON a.m = b.m AND a.t < b.t GROUP BY ALL")
def link_graph_common(spark, d):
    return links.link_graph(_distinct_enc(spark, d), 0.4, "common")


@query(f"WITH {LINKED} SELECT least(t1 % 2, t2 % 2) AS c1, greatest(t1 % 2, t2 % 2) AS c2, count(*) AS n FROM j WHERE s > 0.4 GROUP BY ALL")
def interconnectivity(spark, d):
    enc = _distinct_enc(spark, d)
    return links.interconnectivity(links.link_graph(enc, 0.4), enc.select("tid", (F.col("tid") % 2).alias("cid")))


@query()
def link_cluster_small(spark, d):
    return links.link_cluster(_distinct_enc(spark, d), 4, 0.4)


@query()
def far_seeds(spark, d):
    return es.seed_outliers(_distinct_enc(spark, d), 3, 40)


@query()
def entropy_place_small(spark, d):
    enc = _distinct_enc(spark, d)
    return es.entropy_sample(enc, 3, 40, refit=0.1)


@query()
def propagate_ten(spark, d):
    return propagation.propagate(orders_cells(spark, d), 10)


@query()
def sign_clusters(spark, d):
    return propagation.sign_clusters(propagation.propagate(orders_cells(spark, d), 10), "o_orderpriority")


@query()
def propagation_residual(spark, d):
    cells = orders_cells(spark, d)
    w = propagation.propagate(cells, 9)
    return propagation.residual(propagation.orthonormalised(propagation.normalised(propagation.step(cells, w))), w)


@query("SELECT 'one cluster' AS anchor, 100.0 AS loss_pct UNION ALL SELECT 'singletons', 0.0")
def anchors_loss(spark, d):
    enc = orders_enc(spark, d)
    one = measures.info_loss(enc, anchors.one_cluster(enc)).select(F.lit("one cluster").alias("anchor"), r6(F.col("loss_pct")).alias("loss_pct"))
    return one.unionByName(measures.info_loss(enc, enc.select("tid", F.col("tid").alias("cid"))).select(F.lit("singletons").alias("anchor"), r6(F.col("loss_pct")).alias("loss_pct")))


# --- quality --------------------------------------------------------------------------------------------------

LANG = "l AS (SELECT doc_id AS tid, lang AS cls, CASE WHEN n_chars % 3 = 0 THEN 'en' ELSE lang END AS cid FROM documents), t AS (SELECT cls, cid, count(*) AS n FROM l GROUP BY ALL)"


def _lang(spark, d):
    docs = sources.load(spark, d, "documents").select(F.col("doc_id").alias("tid"), F.col("lang").alias("cls"), F.when(F.col("n_chars") % 3 == 0, "en").otherwise(F.col("lang")).alias("cid"))
    return measures.contingency(docs.select("tid", "cid"), docs.select("tid", "cls"))


@query(f"WITH {LANG} SELECT * FROM t")
def contingency_lang(spark, d):
    return _lang(spark, d)


BEST = "m AS (SELECT sum(n) AS n FROM t WHERE cls = cid)"


@query(f"WITH {LANG}, {BEST} SELECT CAST((SELECT sum(n) FROM t) - n AS BIGINT) AS errors, round(1 - n / (SELECT sum(n) FROM t), 6) + 0.0 AS rate FROM m")
def min_error_lang(spark, d):
    e = measures.min_error(_lang(spark, d))
    return spark.createDataFrame([(e["errors"], round(e["error_rate"], 6))], "errors long, rate double")


PR = "q AS (SELECT a.cls, coalesce((SELECT n FROM t b WHERE b.cls = a.cls AND b.cid = a.cls), 0) AS hit, sum(n) AS o, (SELECT sum(n) FROM t b WHERE b.cid = a.cls) AS z FROM t a GROUP BY a.cls)"


@query(f"WITH {LANG}, {PR} SELECT round(sum(o * hit / z) / sum(o), 6) + 0.0 AS p, round(sum(hit) / sum(o), 6) + 0.0 AS r FROM q")
def precision_recall_lang(spark, d):
    e = measures.min_error(_lang(spark, d))
    return spark.createDataFrame([(round(e["precision"], 6), round(e["recall"], 6))], "p double, r double")


@query(f"WITH {LANG}, {PR} SELECT cls, cls AS cid, round(hit / z, 6) + 0.0 AS precision, round(hit / o, 6) + 0.0 AS recall FROM q")
def cluster_pr(spark, d):
    t = _lang(spark, d)
    mapping = t.select("cls", F.col("cls").alias("cid")).distinct()
    return measures.cluster_pr(t, mapping).select("cls", "cid", r6(F.col("precision")).alias("precision"), r6(F.col("recall")).alias("recall"))


@query(f"WITH {LANG} SELECT CAST(sum(CASE WHEN cls = cid THEN 0 ELSE n END) AS BIGINT) AS errors, CAST(sum(n) AS BIGINT) AS n FROM t")
def class_error_lang(spark, d):
    t = _lang(spark, d)
    return measures.class_error(t, t.select("cls", F.col("cls").alias("cid")).distinct())


@query("SELECT o_orderpriority AS algorithm, min(o_totalprice) AS x_min, max(o_totalprice) AS x_max, round(avg(o_totalprice), 4) AS x_avg, round(var_pop(o_totalprice), 0) AS x_var FROM orders GROUP BY ALL")
def run_stats(spark, d):
    rows = sources.load(spark, d, "orders").select(F.col("o_orderpriority").alias("algorithm"), F.col("o_totalprice").alias("x"))
    return measures.run_stats(rows, "algorithm", ["x"]).select("algorithm", "x_min", "x_max", F.round("x_avg", 4).alias("x_avg"), F.round("x_var", 0).alias("x_var"))


def _reduction_sql(data: str, table: str, attrs: list[str]) -> str:
    return f"SELECT '{data}' AS data, round(100 * (1 - count(*) / sum(n)), 2) + 0.0 AS reduction FROM (SELECT count(*) AS n FROM {table} GROUP BY {', '.join(attrs)})"


@query(f"WITH {ORDERS} {_reduction_sql('orders', 'o', ORDER_ATTRS)} UNION ALL {_reduction_sql('lines', 'lineitem', LINE_ATTRS)}")
def leaf_reduction(spark, d):
    """Reduction by the leaves of phi = 0, which are the distinct tuples."""
    lines = sources.as_relation(sources.load(spark, d, "lineitem"), LINE_ATTRS, "l_orderkey")
    rows = []
    for name, enc in (("orders", orders_enc(spark, d)), ("lines", encode.qualify(lines, LINE_ATTRS))):
        rows.append((name, round(measures.leaf_reduction(summarize(enc, mode="loss", phi=0.0).count(), enc.count()), 2)))
    return spark.createDataFrame(rows, "data string, reduction double")


@query(f"WITH {GROUPED}, n AS (SELECT cid, attr || '=' || val AS val, CAST(3 * m AS BIGINT) AS n FROM k), b AS (SELECT val, cid AS block FROM n QUALIFY row_number() OVER (PARTITION BY val ORDER BY n DESC, cid) = 1), s AS (SELECT n.cid, block, sum(n) AS n FROM n JOIN b USING (val) GROUP BY ALL) SELECT CAST(cid AS BIGINT) AS cid, CAST(block AS BIGINT) AS block, CAST(n AS BIGINT) AS n, round(n / sum(n) OVER (PARTITION BY cid), 6) + 0.0 AS share FROM s")
def block_matrix(spark, d):
    cells = orders_cells(spark, d).select("tid", F.concat_ws("=", "attr", "val").alias("val"))
    return measures.block_matrix(cells, by_priority(spark, d)).withColumn("share", r6(F.col("share")))


@query(f"WITH {GROUPED}, n AS (SELECT DISTINCT cid, attr || '=' || val AS val FROM k) SELECT CAST(a.cid AS BIGINT) AS c1, CAST(b.cid AS BIGINT) AS c2, count(*) AS n FROM n a JOIN n b ON a.val = b.val AND a.cid <= b.cid GROUP BY ALL")
def shared_values(spark, d):
    cells = orders_cells(spark, d).select("tid", F.concat_ws("=", "attr", "val").alias("val"))
    return measures.shared_values(cells, by_priority(spark, d))


@query("SELECT CAST(0 AS BIGINT) AS missing, CAST(0 AS BIGINT) AS twice, CAST(0 AS BIGINT) AS \"foreign\"")
def partition_valid(spark, d):
    return measures.validate_partition(by_priority(spark, d), orders_rel(spark, d))


@query("SELECT round(max(n) / sum(n), 6) + 0.0 AS share FROM (SELECT count(*) AS n FROM orders GROUP BY o_orderstatus)")
def largest_share(spark, d):
    return measures.largest_share(sources.load(spark, d, "orders").select(F.col("o_orderstatus").alias("cid"))).select(r6(F.col("share")).alias("share"))


@query("SELECT round(regr_slope(o_totalprice, o_orderkey), 6) + 0.0 AS slope, round(regr_r2(o_totalprice, o_orderkey), 6) + 0.0 AS r2 FROM orders")
def scaling_fit(spark, d):
    return measures.scaling_fit(sources.load(spark, d, "orders"), "o_orderkey", "o_totalprice").select(r6(F.col("slope")).alias("slope"), r6(F.col("r2")).alias("r2"))


@query()
def predicted_cost(spark, d):
    n = sources.load(spark, d, "orders").count()
    return spark.createDataFrame([(k, float(v)) for k, v in cost_model(n, 12, 3, 4, 20, 60, 3).items()], "phase string, operations double")


# --- workload data --------------------------------------------------------------------------------------------

EDGES = "e AS (SELECT DISTINCT regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS src, unnest(regexp_extract_all(html, 'href=\"(/[^\"]*)\"', 1)) AS dst FROM pages)"


@query(f"WITH {EDGES} SELECT src, dst FROM e")
def hub_authority_edges(spark, d):
    return sources.hub_edges(sources.load(spark, d, "pages"))


def _filter_sql(least: int, rounds: int) -> str:
    parts, last = [EDGES], "e"
    for k in range(rounds):
        for side in ("src", "dst"):
            now = f"{side[0]}{k}"
            parts.append(f"{now} AS MATERIALIZED (SELECT * FROM {last} WHERE {side} IN (SELECT {side} FROM {last} GROUP BY {side} HAVING count(*) > {least}))")
            last = now
    return f"WITH {', '.join(parts)} SELECT src, dst FROM {last}"


@query(_filter_sql(2, 8))
def hub_authority_filter(spark, d):
    return sources.degree_filter(sources.hub_edges(sources.load(spark, d, "pages")), 2)


def _planted_sql(rows: str, m: int, k: int, noise: float = 0.1) -> str:
    streams = [1, *(s for a in range(m) for s in (100 + a, 300 + a, 500 + a))]
    step = lambda inner, c: f"SELECT id, s, (u * u + u * {c} + s) % 2147483647 AS u FROM ({inner})"
    base = f"SELECT id, s, ((id % 2147483647) * 48271 + s * 40692 + 11) % 2147483647 AS u FROM {rows} r(id), (SELECT unnest({streams}) AS s)"
    draws = f"d AS MATERIALIZED (SELECT id, s, u // 256 AS u FROM ({step(step(base, 16807), 39373)}))"
    pick = lambda s: f"max(u) FILTER (s = {s})"
    columns = []
    for a in range(m):
        dom = sources.domain(a)
        value = f"((({pick(1)}) % {k}) * {5 if dom % 7 == 0 else 7} + {3 * a}) % {dom}" if a < 3 else f"({pick(100 + a)}) % {dom}"
        columns.append(f"CAST(CASE WHEN ({pick(500 + a)}) % 1000 < {int(1000 * noise)} THEN ({pick(300 + a)}) % {dom} ELSE {value} END AS VARCHAR) AS a{a}")
    return f"WITH {draws} SELECT id, {', '.join(columns)}, CAST(({pick(1)}) % {k} AS VARCHAR) AS cls FROM d GROUP BY id"


PLANTED_KEYS = "(SELECT o_orderkey FROM orders)"


def planted_orders(spark, d, **options):
    """Planted classes, a tuple for each order, drawn from its key."""
    return sources.planted(sources.load(spark, d, "orders"), key="o_orderkey", **options)


@query(_planted_sql(PLANTED_KEYS, 10, 5))
def planted_ds5(spark, d):
    return planted_orders(spark, d, m=10, k=5)


@query(_planted_sql(PLANTED_KEYS, 10, 10))
def planted_ds10(spark, d):
    return planted_orders(spark, d, m=10, k=10)


@query("SELECT CAST(0 AS BIGINT) AS broken")
def planted_rules_hold(spark, d):
    """Without noise each class fixes its three rule values."""
    rows = planted_orders(spark, d, m=10, k=5, noise=0.0)
    per = rows.groupBy("cls").agg(F.count_distinct("a0", "a1", "a2").alias("n"))
    return per.where("n <> 1").agg(F.count("*").alias("broken"))


@query()
def feature_flags_docs(spark, d):
    return sources.text_flags(sources.load(spark, d, "documents"), sources.load(spark, d, "labels"))


#: Settings of the method in the comparisons on planted classes.
SETTINGS = {"exact": {"mode": "exact"}, "space": {"mode": "space", "space": "1MB", "partitions": 4}, "phi=.75": {"mode": "loss", "phi": 0.75, "partitions": 4}}


@query()
def compare_planted(spark, d):
    """5,000 tuples of five planted classes: the method exact, space- and loss-bounded, sampled entropy, links."""
    return workloads.compare(workloads.planted(spark, 5000), 5, SETTINGS, s=125, theta=0.3)


@query()
def compare_planted_ten(spark, d):
    """The same over ten classes."""
    return workloads.compare(workloads.planted(spark, 5000, k=10), 10, SETTINGS, s=125, theta=0.3)


@query()
def compare_planted_wide(spark, d):
    """8,124 tuples of two classes over 22 attributes of few values."""
    return workloads.compare(workloads.planted_wide(spark), 2, SETTINGS | {"space": {"mode": "space", "space": "128KB", "partitions": 4}}, s=1000, theta=0.8)


@query()
def leaf_reduction_built(spark, d):
    """Leaves built on the flags and the planted sets, against their tuples; leaf_reduction counts those of phi = 0."""
    rels = {"flags": (workloads.flags(spark, d), 2, "128KB"), "wide": (workloads.planted_wide(spark), 2, "128KB"), "five": (workloads.planted(spark, 5000), 5, "1MB"), "ten": (workloads.planted(spark, 5000, k=10), 10, "1MB")}
    return workloads.leaf_reduction(rels, partitions=4)


@query()
def compare_flags(spark, d):
    """Text flags against quality."""
    return workloads.compare(workloads.flags(spark, d), 2, {"exact": {"mode": "exact"}, "space": {"mode": "space", "space": "16KB", "partitions": 2}, "phi=1": {"mode": "loss", "phi": 1.0, "partitions": 2}}, s=100, theta=0.7)


@query()
def web_blocks(spark, d):
    asg, cells = workloads.web(spark, d)
    return measures.block_matrix(cells, asg)


@query()
def value_quality_words(spark, d):
    return workloads.value_quality(workloads.words(spark, d), "w1")


@query()
def scale_planted(spark, d):
    return workloads.scale(spark, [50_000, 100_000, 500_000, 1_000_000], k=10, mode="space", space="256KB")


@query()
def sweep_planted(spark, d):
    """Space and loss bounds on planted classes: leaves, size, phase seconds, quality."""
    return workloads.sweep(workloads.planted(spark, 5000), 5, ["64KB", "128KB", "256KB", "512KB", "1MB", "5MB", None], [0.0, 0.25, 0.5, 0.75, 1.0, 1.25, 1.5], partitions=2)


@query()
def orders_flags(spark, d):
    """Stability over a hundred random orders."""
    return workloads.orders(workloads.flags(spark, d), 2, 100, 100, space="16KB")


@query()
def orders_planted_wide(spark, d):
    """The same for 8,124 tuples of 22 attributes."""
    return workloads.orders(workloads.planted_wide(spark), 2, 100, 1000, space="128KB")


@query()
def equal_input_flags(spark, d):
    return workloads.equal_input(workloads.flags(spark, d), 2, mode="space", space="16KB", partitions=2)


@query()
def branching_planted(spark, d):
    return workloads.branching(workloads.planted(spark, 5000), 5, [2, 4, 8], mode="space", space="256KB", partitions=2)


@query()
def growth_in_k(spark, d):
    return workloads.growth_in_k(workloads.planted(spark, 1_000_000, k=10), [10, 20, 30, 40, 50], mode="space", space="5MB")


@query()
def growth_in_m(spark, d):
    return workloads.growth_in_m(spark, 5_000_000, [5, 10, 20], mode="space", space="5MB")


@query()
def scale_fit(spark, d):
    """Slope and fit of each phase's seconds against the number of tuples."""
    return workloads.scale_fit(spark, [50_000, 100_000, 500_000, 1_000_000], {"space=1MB": {"mode": "space", "space": "1MB"}, "phi=1.2": {"mode": "loss", "phi": 1.2}})


@query()
def outlier_seeds(spark, d):
    return workloads.outliers(workloads.flags(spark, d), 2, 100)


@query()
def other_second_phase(spark, d):
    """Another algorithm over the leaves in place of greedy agglomeration."""
    from infoclust.plans.pipeline import entropy_phase2

    rel = workloads.planted(spark, 5000)
    asg, _ = cluster(rel.enc, 5, mode="space", space="256KB", partitions=2, phase2=entropy_phase2)
    return measures.info_loss(rel.enc, asg)


# --- operators around the methods -----------------------------------------------------------------------------


@query("SELECT e.event_id, max(w.d) AS model_day FROM events e LEFT JOIN (SELECT DISTINCT date_trunc('day', ts) AS d FROM events) w ON w.d <= e.ts GROUP BY e.event_id".replace("max(w.d)", "strftime(max(w.d), '%Y-%m-%d')"))
def asof_model(spark, d):
    """Each event with the latest daily model before it: one ordered pass over the events and models of a day, and for days
    that begin without a model the last one of an earlier day (a row a day)."""
    ev = sources.load(spark, d, "events").select("event_id", "ts", F.col("event_type"))
    models = ev.select(F.date_trunc("day", "ts").cast("timestamp_ntz").alias("ts")).distinct()
    rows = ev.select("event_id", "ts", F.lit(None).cast("timestamp_ntz").alias("m")).unionByName(models.select(F.lit(None).cast("long").alias("event_id"), "ts", F.col("ts").alias("m")))
    w = Window.partitionBy(F.to_date("ts")).orderBy("ts", F.col("m").isNull()).rowsBetween(Window.unboundedPreceding, 0)
    before = Window.orderBy("day").rowsBetween(Window.unboundedPreceding, -1)
    days = rows.groupBy(F.to_date("ts").alias("day")).agg(F.max("m").alias("m")).select("day", F.last("m", ignorenulls=True).over(before).alias("carried"))
    found = rows.withColumn("at", F.last("m", ignorenulls=True).over(w)).where("event_id is not null").withColumn("day", F.to_date("ts")).join(days, "day", "left")
    return found.select("event_id", F.date_format(F.coalesce("at", "carried"), "yyyy-MM-dd").alias("model_day"))


@query("SELECT name, count(*) AS n FROM orders JOIN (VALUES ('low', 0, 100000), ('mid', 100000, 250000), ('high', 250000, 1e12)) b(name, lo, hi) ON o_totalprice >= lo AND o_totalprice < hi GROUP BY ALL")
def range_bucket_join(spark, d):
    b = spark.createDataFrame([("low", 0.0, 100000.0), ("mid", 100000.0, 250000.0), ("high", 250000.0, 1e12)], "name string, lo double, hi double")
    return sources.load(spark, d, "orders").join(F.broadcast(b), F.expr("o_totalprice >= lo AND o_totalprice < hi")).groupBy("name").agg(F.count("*").alias("n"))


@query("SELECT (SELECT count(*) FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)) AS seen, (SELECT count(*) FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)) AS unseen")
def semi_anti_values(spark, d):
    c, o = sources.load(spark, d, "customer"), sources.load(spark, d, "orders").select(F.col("o_custkey").alias("c_custkey"))
    return c.join(o, "c_custkey", "left_semi").agg(F.count("*").alias("seen")).crossJoin(c.join(o, "c_custkey", "left_anti").agg(F.count("*").alias("unseen")))


@query(f"WITH n AS (SELECT o_orderstatus, o_orderpriority, grouping(o_orderstatus) AS g, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority))) SELECT CAST(g AS INTEGER) AS g, round(log2(sum(n)) - sum({h('n')}) / sum(n), 6) + 0.0 AS h FROM n GROUP BY g")
def grouping_sets_entropy(spark, d):
    o = sources.load(spark, d, "orders")
    n = o.groupingSets([["o_orderstatus"], ["o_orderpriority"]], "o_orderstatus", "o_orderpriority").agg(F.grouping("o_orderstatus").cast("int").alias("g"), F.count("*").cast("double").alias("n"))
    return n.groupBy("g").agg(r6(F.log2(F.sum("n")) - F.sum(xlog2x(F.col("n"))) / F.sum("n")).alias("h"))


@query("SELECT lang, source, count(*) AS n FROM documents GROUP BY CUBE (lang, source)")
def cube_cluster_class(spark, d):
    return sources.load(spark, d, "documents").cube("lang", "source").agg(F.count("*").alias("n"))


@query("SELECT p_brand, p_type, n, CAST(rank() OVER (PARTITION BY p_brand ORDER BY n DESC) AS INTEGER) AS rk, CAST(dense_rank() OVER (PARTITION BY p_brand ORDER BY n DESC) AS INTEGER) AS dr, round(percent_rank() OVER (PARTITION BY p_brand ORDER BY n DESC), 6) AS pr, round(cume_dist() OVER (PARTITION BY p_brand ORDER BY n DESC), 6) AS cd FROM (SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY ALL)")
def rank_values(spark, d):
    n = sources.load(spark, d, "part").groupBy("p_brand", "p_type").agg(F.count("*").alias("n"))
    w = Window.partitionBy("p_brand").orderBy(F.desc("n"))
    return n.select("*", F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


@query(greedy_sql(START_ORDERS, "SELECT step, round(sum(loss) OVER (ORDER BY step), 3) + 0.0 AS cum, round(loss - lag(loss) OVER (ORDER BY step), 4) + 0.0 AS rise FROM (SELECT DISTINCT step, loss FROM r WHERE step > 0)"))
def running_loss(spark, d):
    w = Window.orderBy("step")
    m = ga.agglomerate(orders_distinct(spark, d))
    return m.select("step", (F.round(F.sum("loss").over(w), 3) + 0.0).alias("cum"), (F.round(F.col("loss") - F.lag("loss").over(w), 4) + 0.0).alias("rise"))


@query(f"WITH {GROUPED} SELECT CAST(cid AS BIGINT) AS cid, attr, val, round(m, 6) + 0.0 AS mass FROM k QUALIFY row_number() OVER (PARTITION BY cid ORDER BY m DESC, attr, val) <= 3")
def topk_values(spark, d):
    """The three heaviest values of each cluster: a top-k report."""
    w = Window.partitionBy("cid").orderBy(F.desc("mass"), "attr", "val")
    return merge_summaries(spark, d).withColumn("r", F.row_number().over(w)).where("r <= 3").drop("r")


@query("SELECT (SELECT count(*) FROM (SELECT o_custkey FROM orders INTERSECT SELECT c_custkey FROM customer)) AS both, (SELECT count(*) FROM (SELECT c_custkey FROM customer EXCEPT SELECT o_custkey FROM orders)) AS only_one")
def set_ops_clusterings(spark, d):
    o, c = sources.load(spark, d, "orders").select(F.col("o_custkey").alias("k")), sources.load(spark, d, "customer").select(F.col("c_custkey").alias("k"))
    return o.intersect(c).agg(F.count("*").alias("both")).crossJoin(c.subtract(o).agg(F.count("*").alias("only_one")))


@query("SELECT CAST(json_extract_string(props, '$.k') AS INTEGER) AS k, count(*) AS n FROM events GROUP BY ALL")
def json_props(spark, d):
    return sources.load(spark, d, "events").groupBy(F.get_json_object("props", "$.k").cast("int").alias("k")).agg(F.count("*").alias("n"))


@query(f"SELECT o_orderstatus, round(sum({h('n')}), 4) + 0.0 AS x FROM (SELECT o_orderstatus, o_orderpriority, CAST(count(*) AS DOUBLE) AS n FROM orders GROUP BY ALL) GROUP BY ALL")
def sql_functions(spark, d):
    register(spark)
    sources.load(spark, d, "orders").createOrReplaceTempView("sql_orders")
    return spark.sql("SELECT o_orderstatus, round(sum(xlog2x(n)), 4) + 0D AS x FROM (SELECT o_orderstatus, o_orderpriority, CAST(count(*) AS DOUBLE) AS n FROM sql_orders GROUP BY 1, 2) GROUP BY o_orderstatus")


# --- streams --------------------------------------------------------------------------------------------------

EVENTS = "ev AS (SELECT ts, event_type, CAST(CAST(floor(value) AS BIGINT) AS VARCHAR) AS bucket, CAST(CAST(floor(CAST(json_extract_string(props, '$.k') AS INTEGER) / 10.0) AS BIGINT) AS VARCHAR) AS k, strftime(ts, '%H') AS hour FROM events), ec AS (" + " UNION ALL ".join(f"SELECT ts, '{a}' AS attr, coalesce({a}, '∅') AS val FROM ev" for a in streaming.ATTRS) + ")"


def _events(spark, d):
    return streaming.event_tuples(sources.load(spark, d, "events"))


def drained(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run a stream over what there is, into a table of the shared folder (append) or memory (other modes)."""
    spark = stream.sparkSession
    from infoclust.storage import shared_dir

    where = f"{shared_dir(spark)}/{name}-{tempfile.mktemp(prefix='', dir='')[-8:]}"
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", where + "-state").trigger(availableNow=True)
    if mode == "append":
        writer.format("parquet").option("path", where).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(where)
    writer.format("memory").queryName(name).start().awaitTermination()
    return spark.table(name)


@query(f"WITH {EVENTS} SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS start, attr, val, count(*) AS n FROM ec GROUP BY ALL")
def stream_window_summaries(spark, d):
    """Daily counts of each value, as a stream in complete mode."""
    stream = streaming.event_tuples(spark.readStream.schema(streaming.SCHEMA).parquet(f"{d}/events.parquet*"))
    rows = streaming.window_summaries(stream)
    return drained(rows, "window_summaries", "complete").select(F.date_format("start", "yyyy-MM-dd").alias("start"), "attr", "val", "n")


@query(f"WITH {EVENTS}, w AS (SELECT *, unnest([0, 12]) AS back FROM ec) SELECT strftime(CAST(date_trunc('day', ts) AS TIMESTAMP) + to_hours(CASE WHEN hour(ts) >= 12 THEN 12 ELSE 0 END) - to_hours(back), '%Y-%m-%d %H') AS start, attr, val, count(*) AS n FROM w GROUP BY ALL")
def stream_sliding(spark, d):
    return streaming.window_summaries(_events(spark, d), "1 day", slide="12 hours").select(F.date_format("start", "yyyy-MM-dd HH").alias("start"), "attr", "val", "n")


@query(
    "WITH a AS (SELECT user_id, ts, event_type, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE THEN 1 WHEN lag(ts) OVER (PARTITION BY user_id ORDER BY ts) IS NULL THEN 1 ELSE 0 END AS b FROM events),"
    " s AS (SELECT *, sum(b) OVER (PARTITION BY user_id ORDER BY ts, b DESC ROWS UNBOUNDED PRECEDING) AS s FROM a) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n, count(DISTINCT event_type) AS types FROM s GROUP BY user_id, s"
)
def stream_sessions(spark, d):
    return streaming.session_summaries(_events(spark, d)).select("user_id", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n", "types")


@query()
def stream_assign(spark, d):
    """A static model scores the stream."""
    enc = encode.qualify(_events(spark, d).withColumnRenamed("event_id", "tid"), streaming.ATTRS)
    _, model = cluster(enc, 5, mode="space", space="64KB", partitions=4)
    stream = streaming.event_tuples(spark.readStream.schema(streaming.SCHEMA).parquet(f"{d}/events.parquet*"))
    return drained(streaming.assign_stream(stream, model), "assigned").groupBy("cid").agg(F.count("*").alias("n"))


@query("SELECT CAST(count(*) AS DOUBLE) AS n FROM events")
def stream_global_model(spark, d):
    """Mass of the bounded global model after the stream: every event once."""
    from infoclust.storage import shared_dir

    path = f"{shared_dir(spark)}/model-{tempfile.mktemp(prefix='', dir='')[-8:]}"
    stream = streaming.event_tuples(spark.readStream.schema(streaming.SCHEMA).parquet(f"{d}/events.parquet*"))
    q = streaming.summarize_stream(stream, path).option("checkpointLocation", path + "-state").trigger(availableNow=True).start()
    q.awaitTermination()
    last = q.lastProgress["batchId"] if q.lastProgress else 0
    return spark.read.parquet(f"{path}/{last}").agg(F.sum("w").alias("n"))


@query(
    f"WITH {EVENTS}, x AS (SELECT date_trunc('day', ts) AS d, attr, val, count(*) / 4.0 AS m FROM ec GROUP BY ALL), w AS (SELECT d, sum(m) AS w, lag(d) OVER (ORDER BY d) AS b, lag(sum(m)) OVER (ORDER BY d) AS wb FROM x GROUP BY d),"
    f" s AS (SELECT w.d, sum({cost('p.m', 'q.m')}) AS s FROM w JOIN x p ON p.d = w.d JOIN x q ON q.d = w.b AND q.attr = p.attr AND q.val = p.val GROUP BY ALL)"
    f" SELECT strftime(w.d, '%Y-%m-%d') AS start, round(({cost('w', 'wb')} - coalesce(s, 0)) / (w + wb), 6) + 0.0 AS loss FROM w LEFT JOIN s USING (d) WHERE b IS NOT NULL"
)
def window_drift(spark, d):
    return streaming.window_drift(streaming.window_summaries(_events(spark, d))).select(F.date_format("start", "yyyy-MM-dd").alias("start"), r6(F.col("loss")).alias("loss"))
