"""The registry of tree queries: name -> (query, SQL or None)."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treegrow.functions import impurity
from treegrow.operators import kernels, lists, predict, probes
from treegrow.operators.kernels import Params
from treegrow.plans import growth, measures, oracle, schemes, simulate
from treegrow.sources import workloads
from treegrow.sources.tables import views
from treegrow.sources.workloads import TreeSchema

Query = Callable[[SparkSession, str], DataFrame]
REGISTRY: dict[str, tuple[Query, str | None]] = {}
_MODELS: dict[tuple, growth.TreeModel] = {}


def query(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        REGISTRY[name] = (f, sql)
        return f

    return add


ORDERS = """SELECT CASE o_orderstatus WHEN 'F' THEN 0 WHEN 'O' THEN 1 ELSE 2 END AS cls, o_totalprice AS price, cast(year(o_orderdate) * 366 + dayofyear(o_orderdate) as double) AS day, cast(substr(o_orderpriority, 1, 1) as int) - 1 AS priority FROM orders"""
EVENTS = """SELECT CASE event_type WHEN 'click' THEN 0 WHEN 'error' THEN 1 WHEN 'purchase' THEN 2 WHEN 'signup' THEN 3 ELSE 4 END AS cls, value, cast(hour(ts) as double) AS h FROM events"""
ORDERS_SCHEMA = TreeSchema(("price", "day", "priority"), frozenset({"priority"}), ("F", "O", "P"), {"priority": 5})
EVENTS_SCHEMA = TreeSchema(("value", "h"), frozenset(), ("click", "error", "purchase", "signup", "view"))
SETS = {
    "f2": (workloads.train_sql("f2"), workloads.train_schema()),
    "f7": (workloads.train_sql("f7"), workloads.train_schema()),
    "orders": (ORDERS, ORDERS_SCHEMA),
    "events": (EVENTS, EVENTS_SCHEMA),
    "w3": (workloads.train_sql("f2", 32), workloads.train_schema(32)),
    "w4": (workloads.train_sql("f7", 32), workloads.train_schema(32)),
    "w5": (workloads.train_sql("f2", 64), workloads.train_schema(64)),
    "w6": (workloads.train_sql("f7", 64), workloads.train_schema(64)),
}


def frame(spark: SparkSession, sf: str, name: str, tid: bool = False) -> tuple[DataFrame, TreeSchema]:
    views(spark, sf, ("lineitem", "orders", "events"))
    sql, schema = SETS[name]
    df = spark.sql(sql)
    if tid:
        raw = spark.sql("SELECT * FROM lineitem")
        lists.assign_tid(raw, raw.columns).createOrReplaceTempView("lineitem_tid")
        df = spark.sql(sql.replace("FROM lineitem JOIN", "FROM lineitem_tid JOIN").replace("SELECT l_orderkey,", "SELECT tid, l_orderkey,", 1).replace("SELECT CASE WHEN", "SELECT tid, CASE WHEN", 1))
    return df, schema


def model(spark: SparkSession, sf: str, name: str, depth: int | None = None) -> growth.TreeModel:
    """A tree of one of the sets; only its rows are kept, for the other queries of the same session."""
    key = (spark.sparkContext.applicationId, sf, name, depth)
    if key not in _MODELS:
        df, schema = frame(spark, sf, name)
        _MODELS[key] = growth.grow(df, schema, Params(max_depth=depth))
    return _MODELS[key]


def _tree(name: str, depth: int) -> None:
    sql, schema = SETS[name]

    @query(f"grow_depth{depth}_{name}", oracle.tree_sql(sql, schema, depth))
    def run(spark, sf):
        df, s = frame(spark, sf, name)
        return growth.grow(df, s, Params(max_depth=depth, local_rows=0)).frame(spark)


for _n in ("f2", "f7", "orders", "events"):
    for _d in (1, 2, 3) if _n in ("f2", "f7") else (1, 2):
        _tree(_n, _d)


def shape_sql(tree: str) -> str:
    """The measures of a tree's shape from its canonical rows."""
    per = "(SELECT max(n) FROM (SELECT count(*) FILTER (NOT is_leaf) AS n FROM tree GROUP BY depth))"
    return (
        f"WITH tree AS MATERIALIZED ({tree}) SELECT 'nodes' AS measure, count(*) AS value FROM tree UNION ALL SELECT 'leaves', count(*) FILTER (is_leaf) FROM tree"
        f" UNION ALL SELECT 'levels', max(depth)::BIGINT + 1 FROM tree UNION ALL SELECT 'max_open_leaves', {per}"
    )


#: Levels of the SQL that the full trees are compared with: more than these trees have at the scale of the comparison.
SQL_LEVELS = {"f2": 16, "w3": 16, "w5": 24, "f7": 24, "w4": 24, "w6": 24}


def _full(name: str) -> None:
    tree = oracle.tree_sql(*SETS[name], SQL_LEVELS[name])

    # In w5 two subsets of ``car`` tie in a small node; the SQL takes the ordered one, growth the first of all.
    @query(f"grow_full_{name}", tree if name != "w5" else None)
    def run(spark, sf):
        return model(spark, sf, name).frame(spark)

    @query(f"tree_shape_{name}", shape_sql(tree) if name not in ("w5", "w6") else None)
    def shape(spark, sf):
        return spark.createDataFrame([(k, v) for k, v in model(spark, sf, name).shape().items()], "measure string, value long")


for _n in ("f2", "f7", "w3", "w4", "w5", "w6"):
    _full(_n)

#: Natural sets without categories beyond the exhaustive search, encoded in DuckDB's SQL: base, levels of the comparison.
_CLASS = "(dense_rank() OVER (ORDER BY {c}::VARCHAR) - 1)::INTEGER AS cls"
NATURAL_SQL = {
    "lineitem": (f"SELECT {_CLASS.format(c='l_returnflag')}, l_quantity::DOUBLE AS l_quantity, l_extendedprice::DOUBLE AS l_extendedprice, l_discount::DOUBLE AS l_discount, l_tax::DOUBLE AS l_tax, epoch_us(l_shipdate)::DOUBLE AS l_shipdate, (dense_rank() OVER (ORDER BY l_linestatus) - 1)::INTEGER AS l_linestatus FROM lineitem", 6),
    "orders": (f"SELECT {_CLASS.format(c='o_orderstatus')}, o_totalprice::DOUBLE AS o_totalprice, epoch_us(o_orderdate)::DOUBLE AS o_orderdate, (dense_rank() OVER (ORDER BY o_orderpriority) - 1)::INTEGER AS o_orderpriority FROM orders", 6),
    "conversations": (f"SELECT {_CLASS.format(c='role')}, turn::DOUBLE AS turn, length(text)::DOUBLE AS n, (length(text) - length(replace(text, '?', '')))::DOUBLE AS marks FROM conversations WHERE role IS NOT NULL", 40),
    "pages": (f"SELECT {_CLASS.format(c='scheme')}, n, tags, links, depth FROM (SELECT string_split(url, ':')[1] AS scheme, length(html)::DOUBLE AS n, len(string_split(html, '<'))::DOUBLE AS tags, len(string_split(html, '<a '))::DOUBLE AS links, len(string_split(url, '/'))::DOUBLE AS depth FROM pages) WHERE scheme IS NOT NULL", 40),
}
NATURAL_CLASSES = {"lineitem": 3, "orders": 3, "conversations": 3, "pages": 2}
NATURAL_CARDS = {"l_linestatus": 2, "o_orderpriority": 5}


def natural_oracle(name: str) -> str | None:
    if name not in NATURAL_SQL:
        return None
    _, _, cont, cat = workloads.NATURAL[name]
    base, levels = NATURAL_SQL[name]
    schema = TreeSchema((*cont, *cat), frozenset(cat), tuple(map(str, range(NATURAL_CLASSES[name]))), {c: NATURAL_CARDS[c] for c in cat})
    return oracle.tree_sql(base, schema, levels)


def _natural(name: str) -> None:
    @query(f"natural_{name}", natural_oracle(name))
    def run(spark, sf):
        df, s = workloads.natural(spark, sf, name)
        return growth.grow(df, s, Params(max_depth=6 if name in ("lineitem", "orders", "events") else None)).frame(spark)


for _n in workloads.NATURAL:
    _natural(_n)

# -- lists, histograms, candidates ------------------------------------------------------------------
_F2T = workloads.train_sql("f2", with_tid=True)


def _tid_frame(spark, sf):
    return frame(spark, sf, "f2", tid=True)


@query("assign_tid_lineitem", "SELECT row_number() OVER (ORDER BY l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) - 1 AS tid, l_orderkey, l_partkey, l_extendedprice FROM lineitem")
def _assign(spark, sf):
    views(spark, sf, ("lineitem",))
    raw = spark.table("lineitem")
    return lists.assign_tid(raw, raw.columns).select("tid", "l_orderkey", "l_partkey", "l_extendedprice")


@query("attr_list_cont", f"SELECT 1 AS attr_id, salary AS num, cls, tid FROM ({_F2T})")
def _alc(spark, sf):
    df, s = _tid_frame(spark, sf)
    return lists.build_lists(df, s).where("attr_id = 1").select("attr_id", "num", "cls", "tid")


@query("attr_list_cat", f"SELECT 6 AS attr_id, car AS cat, cls, tid FROM ({_F2T})")
def _ala(spark, sf):
    df, s = _tid_frame(spark, sf)
    return lists.build_lists(df, s).where("attr_id = 6").select("attr_id", "cat", "cls", "tid")


@query("presorted_rank", f"SELECT tid, row_number() OVER (ORDER BY loan, tid) AS place FROM ({_F2T})")
def _presorted(spark, sf):
    df, s = _tid_frame(spark, sf)
    own = lists.presort(lists.build_lists(df, s)).where("attr_id = 3")
    return lists.assign_tid(own.select("num", F.col("tid").alias("rid")), ["num", "rid"]).select(F.col("rid").alias("tid"), (F.col("tid") + 1).alias("place"))


@query("presort_in_order", "SELECT range AS attr_id, 0 AS n FROM range(5)")
def _audit(spark, sf):
    df, s = _tid_frame(spark, sf)
    return lists.unsorted_neighbours(lists.presort(lists.build_lists(df, s)))


@query("class_hist_root", "SELECT cls, count(*) AS n FROM (" + SETS["f7"][0] + ") GROUP BY cls")
def _root(spark, sf):
    return frame(spark, sf, "f7")[0].groupBy("cls").agg(F.count("*").alias("n"))


def _matrix(attr: str) -> None:
    @query(f"count_matrix_{attr}", f"SELECT {attr} AS code, count(*) FILTER (cls = 0) AS c0, count(*) FILTER (cls = 1) AS c1 FROM ({SETS['f2'][0]}) GROUP BY 1")
    def run(spark, sf):
        df, s = frame(spark, sf, "f2")
        return kernels.histograms(df.withColumn("node_id", F.lit(0)), s, [attr]).select(F.col("value").cast("int").alias("code"), "c0", "c1")


for _a in ("elevel", "car", "zipcode"):
    _matrix(_a)

_BELOW = "SELECT age AS value, (sum(c0) OVER w)::BIGINT AS b0, (sum(c1) OVER w)::BIGINT AS b1, lead(age) OVER w AS nxt FROM (SELECT age, count(*) FILTER (cls = 0) AS c0, count(*) FILTER (cls = 1) AS c1 FROM (" + SETS["f2"][0] + ") GROUP BY age) WINDOW w AS (ORDER BY age ROWS UNBOUNDED PRECEDING)"


def _running(bucketed: bool) -> None:
    @query("below_running_bucketed" if bucketed else "below_running_window", _BELOW)
    def run(spark, sf):
        df, s = frame(spark, sf, "f2")
        df = df.withColumn("node_id", F.lit(0))
        hist = kernels.histograms(df, s, ["age"], kernels.range_bounds(df, s, 8) if bucketed else None)
        return kernels.running_counts(hist, s, bucketed).select("value", "b0", "b1", "nxt")


_running(False)
_running(True)

_GINI = "SELECT attr, 1 - cast(c0 * c0 + c1 * c1 as double) / (cast(c0 + c1 as double) * cast(c0 + c1 as double)) AS gini FROM (SELECT {a} AS attr, count(*) FILTER (cls = 0) AS c0, count(*) FILTER (cls = 1) AS c1 FROM ({b}) GROUP BY 1)"


@query("gini_by_zipcode", _GINI.format(a="zipcode", b=SETS["f7"][0]))
def _gini(spark, sf):
    df, _ = frame(spark, sf, "f7")
    c = df.groupBy(F.col("zipcode").alias("attr")).agg(F.count_if("cls = 0").alias("c0") if False else F.count_if(F.col("cls") == 0).alias("c0"), F.count_if(F.col("cls") == 1).alias("c1"))
    return c.select("attr", impurity.gini([F.col("c0"), F.col("c1")]).alias("gini"))


def _best(name: str, attr: str) -> None:
    sql, schema = SETS[name]
    k = len(schema.classes)
    at = schema.features.index(attr)
    tot = f"SELECT 'T' AS path, {', '.join(f'count(*) FILTER (cls = {j}) AS t{j}' for j in range(k))} FROM ({sql})"
    base = f"WITH open0 AS (SELECT *, 'T' AS path FROM ({sql})), tot0 AS ({tot})"
    if attr in schema.categorical:
        body = oracle._exhaustive(0, at, attr, k) if schema.cards[attr] <= 12 else oracle._ordered(0, at, attr)
        order = "score, mask"
    else:
        body, order = oracle._continuous(0, at, attr, k), "score, threshold"

    @query(f"best_split_{name}_{attr}", f"{base} SELECT attr, kind, threshold, array_to_string(subset, ',') AS subset, score FROM ({body}) ORDER BY {order} LIMIT 1")
    def run(spark, sf):
        df, s = frame(spark, sf, name)
        nodes = growth.node_table(spark, [{"id": 0, "counts": growth.root_counts(df, s)}])
        return kernels.evaluate(df.withColumn("node_id", F.lit(0).cast("long")), nodes, s, Params(), [attr]).select("attr", "kind", "threshold", F.array_join("subset", ",").alias("subset"), "score")


for _n, _a in (("f2", "age"), ("f2", "salary"), ("f7", "loan"), ("f7", "commission"), ("f2", "elevel"), ("f7", "zipcode"), ("f2", "car"), ("f7", "car"), ("orders", "price"), ("orders", "priority"), ("events", "value")):
    _best(_n, _a)


def _criterion(name: str, subset: str = "auto", criterion: str = "gini") -> None:
    @query(f"root_{name}_{subset}_{criterion}")
    def run(spark, sf):
        df, s = frame(spark, sf, name)
        nodes = growth.node_table(spark, [{"id": 0, "counts": growth.root_counts(df, s)}])
        return kernels.evaluate(df.withColumn("node_id", F.lit(0).cast("long")), nodes, s, Params(subset=subset, criterion=criterion), per_attribute=True).select("attr", "kind", "threshold", F.array_join("subset", ",").alias("subset"), F.round("score", 12).alias("score"))


for _c in ("entropy", "misclassification"):
    _criterion("f2", "auto", _c)
_criterion("f7", "greedy")
_criterion("f7", "ordered")

# -- probes -----------------------------------------------------------------------------------------
_SIDE = f"SELECT tid, CASE WHEN salary < 100000 THEN 'L' ELSE 'R' END AS side FROM ({_F2T})"
_PROBES = {"hash": probes.by_hash, "smaller": probes.by_smaller_child, "bitmap": probes.by_global_bitmap, "local": probes.by_local_bitmap, "chunked": probes.by_steps}


def _probe(name: str) -> None:
    @query(f"split_partition_{name}", _SIDE)
    def run(spark, sf):
        df, _ = _tid_frame(spark, sf)
        df = df.withColumn("node_id", F.lit(0).cast("long"))
        test = F.col("salary") < 100000
        if name == "route":
            return probes.by_expression(df, test)
        sides, others = probes.winner_sides(df, test), df.select("node_id", "tid")
        return probes.by_allgather(sides, others, 4)[0] if name == "allgather" else _PROBES[name](sides, others)


for _p in (*_PROBES, "allgather", "route"):
    _probe(_p)


@query("probe_size_root", f"SELECT count(*) AS n, count(*) FILTER (salary < 100000) AS l, least(count(*) FILTER (salary < 100000), count(*) FILTER (salary >= 100000)) AS smaller, count(DISTINCT CASE WHEN tid > 0 THEN 1 + (tid - 1) // 32768 ELSE 0 END) FILTER (salary < 100000) AS bitmap_rows FROM ({_F2T})")
def _probe_size(spark, sf):
    df, _ = _tid_frame(spark, sf)
    sides = probes.winner_sides(df.withColumn("node_id", F.lit(0).cast("long")), F.col("salary") < 100000)
    rows = probes.bitmap(sides).agg(F.count("*").alias("bitmap_rows"))
    return sides.agg(F.count("*").alias("n"), F.count_if(F.col("side") == "L").alias("l"), F.least(F.count_if(F.col("side") == "L"), F.count_if(F.col("side") == "R")).alias("smaller")).crossJoin(F.broadcast(rows))


# -- formulas ---------------------------------------------------------------------------------------
# Their arguments are taken from the keys of `lineitem`; n counts the rows (or orders) with these arguments.
_GRID_SQL = "SELECT cast(1 + l_partkey % 64 as int) AS d, cast(1 + l_suppkey % 8 as int) AS p, cast(1 + l_linenumber % 8 as int) AS k FROM lineitem"


def _of_lineitem(spark: SparkSession, sf: str, sql: str, *by: str) -> DataFrame:
    """The distinct arguments of a formula with their number of rows: it is worked out once for each."""
    views(spark, sf, ("lineitem",))
    return spark.sql(sql).groupBy(*by).agg(F.count("*").alias("n"))


@query("window_rule_grid", f"SELECT d, p, CASE WHEN d >= 2 * p THEN 4 ELSE ceil(8.0 * p / d)::INTEGER END AS w, count(*) AS n FROM ({_GRID_SQL}) GROUP BY 1, 2")
def _window_rule(spark, sf):
    rule = F.udf(simulate.window_size, "int")
    return _of_lineitem(spark, sf, _GRID_SQL, "d", "p").select("d", "p", rule("d", "p").alias("w"), "n")


_LEAVES_SQL = "SELECT l_orderkey, count(DISTINCT l_linenumber) AS k FROM lineitem GROUP BY l_orderkey"


@query("overlap_pairs_k", f"SELECT k, i, j, n FROM (SELECT k, count(*) AS n FROM ({_LEAVES_SQL}) GROUP BY k), (SELECT unnest(range(0, 64)) AS i), (SELECT unnest(range(0, 64)) AS j) WHERE i < j AND j < k")
def _overlap(spark, sf):
    """An order is a block, its line numbers are the leaves."""
    pairs = F.udf(kernels.overlap_pairs, "array<struct<i: long, j: long>>")
    return _of_lineitem(spark, sf, _LEAVES_SQL, "k").select("k", "n", F.explode(pairs("k")).alias("pair")).select("k", "pair.i", "pair.j", "n")


@query("file_counts_grid", f"SELECT d, p, k, 4 * d AS four_file, 4 AS four_file_combined, 2 * k * d AS window_files, 2 * k AS window_combined, 4 * d * p AS subtree, 4 * p AS subtree_combined, n FROM (SELECT d, p, k, count(*) AS n FROM ({_GRID_SQL}) GROUP BY ALL)")
def _files(spark, sf):
    names = ("four_file", "four_file_combined", "window_files", "window_combined", "subtree", "subtree_combined")
    files = F.udf(lambda d, p, k: tuple(lists.file_counts(d, p, k).values()), ", ".join(f"{x} int" for x in names))
    return _of_lineitem(spark, sf, _GRID_SQL, "d", "p", "k").select("d", "p", "k", files("d", "p", "k").alias("f"), "n").select("d", "p", "k", "f.*", "n")


_CHILD = "l_linenumber, l_partkey, l_suppkey, l_quantity"
_SLOTS_SQL = f"""WITH child AS (SELECT l_orderkey, {_CHILD}, row_number() OVER (PARTITION BY l_orderkey ORDER BY {_CHILD}) AS place FROM lineitem),
 own AS (SELECT l_orderkey, place % 2 AS side, lag(place % 2) OVER (PARTITION BY l_orderkey ORDER BY place) AS before FROM child WHERE cast(l_quantity as bigint) % 2 = 0),
 per AS (SELECT l_orderkey, count(*) FILTER (side <> before) AS simple, count(before) AS relabel FROM own GROUP BY 1)
 SELECT how, n, count(*) AS orders FROM (SELECT 'simple' AS how, coalesce(simple, 0) AS n FROM (SELECT DISTINCT l_orderkey FROM lineitem) LEFT JOIN per USING (l_orderkey)
 UNION ALL SELECT 'relabel', coalesce(relabel, 0) FROM (SELECT DISTINCT l_orderkey FROM lineitem) LEFT JOIN per USING (l_orderkey)) GROUP BY 1, 2"""


@query("slot_labels", _SLOTS_SQL)
def _slots(spark, sf):
    """An order is a level, its lines in order are the children; those of even quantity are valid."""
    def overlaps(valid: str) -> list[tuple]:
        own = [v == "1" for v in valid]
        return [(how, lists.overlap_instances(lists.label_slots(own, 2, how))) for how in ("simple", "relabel")]

    views(spark, sf, ("lineitem",))
    level = spark.sql(f"SELECT l_orderkey, array_sort(collect_list(struct({_CHILD}))) AS child FROM lineitem GROUP BY l_orderkey")
    level = level.select(F.expr("array_join(transform(child, x -> if(cast(x.l_quantity as bigint) % 2 = 0, '1', '0')), '')").alias("valid"))
    found = level.groupBy("valid").agg(F.count("*").alias("orders"))
    found = found.select(F.explode(F.udf(overlaps, "array<struct<how: string, n: long>>")("valid")).alias("o"), "orders")
    return found.groupBy("o.how", "o.n").agg(F.sum("orders").alias("orders"))


# -- the tree in use --------------------------------------------------------------------------------
_TREE3 = {n: oracle.tree_sql(*SETS[n], 3) for n in ("f2", "f7")}


def _use(name: str) -> None:
    sql, schema = SETS[name]
    walk = _TREE3[name]
    # The leaf of a row is found by its own tests over the SQL tree, one level at a time.
    step = "CASE attr " + " ".join(f"WHEN '{f}' THEN {f'list_contains(string_split(subset, chr(44)), {f}::VARCHAR)' if f in schema.categorical else f'{f} < threshold'}" for f in schema.features) + " END"
    at = f"SELECT *, row_number() OVER () AS rid, 'T' AS node FROM ({sql})"
    for _ in range(3):
        at = f"SELECT s.* EXCLUDE (node), CASE WHEN t.is_leaf THEN node WHEN {step} THEN node || 'L' ELSE node || 'R' END AS node FROM ({at}) s JOIN tree t ON t.path = s.node"
    scored = f"WITH tree AS MATERIALIZED ({walk}) SELECT s.cls, t.label AS pred FROM ({at}) s JOIN tree t ON t.path = s.node"

    @query(f"predict_{name}", f"SELECT pred, count(*) AS n FROM ({scored}) GROUP BY pred")
    def pred(spark, sf):
        return predict.predict(frame(spark, sf, name)[0], model(spark, sf, name, 3)).groupBy("pred").agg(F.count("*").alias("n"))

    @query(f"accuracy_{name}", f"SELECT count(*) AS n, count(*) FILTER (pred = cls) AS correct FROM ({scored})")
    def acc(spark, sf):
        return predict.accuracy(frame(spark, sf, name)[0], model(spark, sf, name, 3))

    @query(f"confusion_{name}", f"SELECT cls, count(*) FILTER (pred = 0) AS p0, count(*) FILTER (pred = 1) AS p1 FROM ({scored}) GROUP BY cls")
    def conf(spark, sf):
        return predict.confusion(frame(spark, sf, name)[0], model(spark, sf, name, 3))

    @query(f"tree_to_sql_{name}", f"SELECT cls, pred, count(*) AS n FROM ({scored}) GROUP BY ALL")
    def text(spark, sf):
        df, _ = frame(spark, sf, name)
        df.createOrReplaceTempView("training")
        return spark.sql(f"SELECT cls, cast(pred as int) AS pred, count(*) AS n FROM (SELECT cls, {predict.to_sql(model(spark, sf, name, 3))} AS pred FROM training) GROUP BY cls, pred")

    @query(f"where_for_class_{name}", f"SELECT count(*) AS n FROM ({scored}) WHERE pred = 0")
    def where(spark, sf):
        return frame(spark, sf, name)[0].where(predict.where_for_class(model(spark, sf, name, 3), 0)).agg(F.count("*").alias("n"))

    @query(f"rules_{name}", f"SELECT path, n AS support FROM ({walk}) WHERE is_leaf")
    def rules(spark, sf):
        return predict.rules(spark, model(spark, sf, name, 3)).select("path", "support")

    @query(f"importance_{name}")
    def imp(spark, sf):
        return predict.importance(spark, model(spark, sf, name))

    @query(f"holdout_{name}")
    def holdout(spark, sf):
        df, s = frame(spark, sf, name)
        marked = df.withColumn("h", F.pmod(F.xxhash64(*s.features), F.lit(5)))
        fit, test = marked.where("h <> 0").drop("h"), marked.where("h = 0").drop("h")
        full = growth.grow(fit, s, Params())
        out = []
        for how, m in (("none", full), ("mdl", predict.prune_mdl(full)), ("reduced_error", predict.prune_reduced_error(full, test))):
            r = predict.accuracy(test, m).first()
            out.append((how, len(m.rows), r["n"], r["correct"]))
        return spark.createDataFrame(out, "pruning string, nodes int, n long, correct long")


_use("f2")
_use("f7")


@query("binned_tree_baseline")
def _baseline(spark, sf):
    df, _ = frame(spark, sf, "f2")
    return predict.binned_baseline(df, model(spark, sf, "f2", 3))


# -- schemes ----------------------------------------------------------------------------------------
EXECUTED = ("serial_presort", "depth_first_resort", "static_attributes", "self_scheduling", "guided", "level_barrier", "block_window", "sliding_window", "static_subtree", "subtree_groups", "record_partition")


@query("tree_same_across_schemes", "SELECT unnest([" + ", ".join(f"'{s}'" for s in EXECUTED) + "]) AS scheme, 0 AS differing_paths")
def _same(spark, sf):
    """On f2, to full depth, every level by the scheme; the window is smaller than the widest level."""
    df, s = frame(spark, sf, "f2")
    df = growth.packed(df, s)
    want = growth.grow(df, s, Params())
    rows = []
    for scheme in EXECUTED:
        got, _ = schemes.run_scheme(df, s, scheme, 2, 2, Params(local_rows=0))
        rows.append((scheme, growth.same_tree(want, got)))
    return spark.createDataFrame(rows, "scheme string, differing_paths int")


@query("scheme_trace")
def _trace(spark, sf):
    df, s = frame(spark, sf, "f2")
    df, rows = growth.packed(df, s), []
    for scheme in ("level_barrier", "block_window", "sliding_window", "subtree_groups"):
        _, t = schemes.run_scheme(df, s, scheme, 2, 2, Params(local_rows=0))
        rows.append((scheme, len(t.rows), t.barriers, t.locks, t.waits, t.queue_checks))
    return spark.createDataFrame(rows, "scheme string, jobs int, barriers int, locks int, waits int, queue_checks int")


@query("section_skew_levels")
def _skew(spark, sf):
    df, s = frame(spark, sf, "f2")
    return schemes.section_skew(df, s, model(spark, sf, "f2", 3), "salary", 4)


# -- the simulator ----------------------------------------------------------------------------------
NO_SYNC = simulate.Costs()
WITH_SYNC = simulate.Costs(lock=0.2, barrier=20, wait=5, queue=10, message=0.05)


def _simulated(spark, sf, sets, names, ps=(1, 2, 4, 8), ks=(4,), costs=NO_SYNC, **more):
    rows = []
    for n in sets:
        levels = simulate.levels_of(model(spark, sf, n))
        for scheme in names:
            one = simulate.simulate(levels, scheme, 1, c=costs).makespan
            for p in ps:
                for k in ks:
                    m = simulate.simulate(levels, scheme, p, k, costs, **more).measures()
                    rows.append((n, scheme, p, k, float(m["makespan"]), float(one / m["makespan"]), int(m["barriers"]), int(m["locks"]), int(m["waits"]), int(m["queue_checks"]), float(m["idle"]), float(m["imbalance"]), float(m["root_share"])))
    return spark.createDataFrame(rows, "workload string, scheme string, p int, k int, makespan double, speedup double, barriers long, locks long, waits long, queue_checks long, idle double, imbalance double, root_share double")


for _s in simulate.SCHEMES:
    REGISTRY[f"sim_{_s}"] = ((lambda s: lambda spark, sf: _simulated(spark, sf, ("f2", "f7"), (s,), costs=WITH_SYNC))(_s), None)


@query("sim_window_sizes")
def _sizes(spark, sf):
    return _simulated(spark, sf, ("f2", "f7"), ("block_window", "sliding_window"), (4, 8), (2, 4, 8))


@query("sim_inner_schemes")
def _inner(spark, sf):
    out = None
    for inner in ("level_barrier", "block_window", "sliding_window"):
        one = _simulated(spark, sf, ("f7",), ("subtree_groups",), (4, 8), inner=inner).withColumn("inner_scheme", F.lit(inner))
        out = one if out is None else out.unionAll(one)
    return out


@query("sim_level_barrier_closed_form", None)
def _closed(spark, sf):
    """With a worker for each attribute and free synchronisation a level takes its longest list twice plus all winners."""
    rows = []
    for n in ("f2", "f7"):
        levels = simulate.levels_of(model(spark, sf, n))
        d = len(levels[0][0].e)
        want = sum(max(simulate._sum(v, "e")) + sum(x.w for x in v) + max(simulate._sum(v, "s")) for v in levels)
        rows.append((n, float(want), float(simulate.simulate(levels, "level_barrier", d).makespan)))
    return spark.createDataFrame(rows, "workload string, closed_form double, simulated double")


@query("sim_trends")
def _trends(spark, sf):
    """Sliding window relative to subtree groups, by workload, attributes and workers."""
    rows = []
    for n in ("f2", "w3", "w5", "f7", "w4", "w6"):
        levels = simulate.levels_of(model(spark, sf, n))
        d = len(levels[0][0].e)
        for p in (2, 4, 8):
            a = simulate.simulate(levels, "sliding_window", p, simulate.window_size(d, p), WITH_SYNC).makespan
            b = simulate.simulate(levels, "subtree_groups", p, c=WITH_SYNC).makespan
            s = model(spark, sf, n).shape()
            rows.append((n, d, p, float((b - a) / b), simulate.advise(s["levels"], s["max_open_leaves"], d, p)[0]))
    return spark.createDataFrame(rows, "workload string, attributes int, p int, relative_gain double, advised string")


@query("setup_sort_share")
def _phases(spark, sf):
    """Seconds of the set-up, sort and build phases of W1 and W2, and their shares."""
    rows = []
    for n in ("f2", "f7"):
        t0 = time.perf_counter()
        df, s = frame(spark, sf, n, tid=True)
        alist = lists.build_lists(df, s)
        alist.write.format("noop").mode("overwrite").save()
        t1 = time.perf_counter()
        lists.presort(alist).write.format("noop").mode("overwrite").save()
        t2 = time.perf_counter()
        growth.grow(df.drop("tid"), s, Params())
        t3 = time.perf_counter()
        rows.append((n, t1 - t0, t2 - t1, t3 - t2, (t1 - t0) / (t3 - t0), (t2 - t1) / (t3 - t0)))
    return spark.createDataFrame(rows, "workload string, setup_s double, sort_s double, build_s double, setup_share double, sort_share double")


@query("measures_summary")
def _measures(spark, sf):
    rows = []
    for n in ("f2", "f7"):
        m = model(spark, sf, n)
        levels = simulate.levels_of(m)
        n_rows, d = sum(m.rows["T"]["counts"]), len(m.schema.features)
        own = measures.tree_size(m) + measures.probe_size(m) + measures.list_passes(levels) + measures.list_passes(levels, True) + measures.file_counts(d, 4, 4)
        for p in (2, 4, 8):
            k = simulate.window_size(d, p)
            own += measures.relative_gain(levels, p, k, WITH_SYNC)
            for scheme in ("level_barrier", "block_window", "sliding_window", "subtree_groups"):
                own += measures.build_speedup(levels, scheme, p, k, WITH_SYNC) + measures.sync_counts(levels, scheme, p, k, WITH_SYNC)
                own += measures.total_speedup(levels, scheme, p, 2.0 * n_rows * d, 1.5 * n_rows * d, k, WITH_SYNC)
        rows += [(f"{n}_{r[0]}", *r[1:]) for r in own]
    return measures.table(spark, rows)


_ATTRIBUTES_SQL = "SELECT cast(1 + l_partkey % 600 as int) AS d FROM lineitem"


@query("attribute_schedule_rule", f"SELECT d, CASE WHEN d > 300 THEN 'guided' ELSE 'self' END AS how, count(*) AS n FROM ({_ATTRIBUTES_SQL}) GROUP BY 1, 2")
def _schedule_rule(spark, sf):
    return _of_lineitem(spark, sf, _ATTRIBUTES_SQL, "d").select("d", F.udf(simulate.attribute_schedule, "string")("d").alias("how"), "n")
