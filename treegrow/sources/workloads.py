"""Training sets as SQL text that Spark and DuckDB both run, and as encoded frames."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treegrow.sources.tables import views

MAX_CATEGORIES = 10_000


@dataclass(frozen=True)
class TreeSchema:
    """Names of the features, in attribute order, and which of them are categorical (dense integer codes)."""

    features: tuple[str, ...]
    categorical: frozenset[str] = frozenset()
    classes: tuple[str, ...] = ("A", "B")
    cards: dict[str, int] = field(default_factory=dict, hash=False)

    @property
    def continuous(self) -> tuple[str, ...]:
        return tuple(f for f in self.features if f not in self.categorical)


BASE = ("age", "salary", "commission", "loan", "hyears", "elevel", "car", "zipcode")
BASE_CAT = frozenset({"elevel", "car", "zipcode"})
BASE_CARDS = {"elevel": 5, "car": 20, "zipcode": 9}


def pads(attrs: int) -> dict[str, str]:
    """Filler attributes 9 to ``attrs``: odd ones continuous with 1009 values, even ones categorical with 7."""
    out = {}
    for i in range(9, attrs + 1):
        x = f"(l_partkey * {2 * i + 1} + l_suppkey * {i + 7} + l_orderkey * {i * i + 3})"
        out[f"pad{i}"] = f"cast({x} % 1009 as double)" if i % 2 else f"cast({x} % 7 as int)"
    return out


def train_sql(fn: str, attrs: int = 8, row_mod: int = 1, with_tid: bool = False) -> str:
    """Columns cls, the features, and l_* key columns; the class function is the easy ``f2`` or the hard ``f7``."""
    pad = pads(attrs)
    extra = "".join(f", {x} AS {n}" for n, x in pad.items())
    base = f"""SELECT l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate,
 cast(20 as double) + (l_quantity - 1) * 60 / 49 AS age, cast(20000 as double) + (l_extendedprice - 900) * 130000 / 104100 AS salary,
 o_totalprice AS loan, cast(1 + dayofyear(l_shipdate) % 30 as double) AS hyears, cast(l_linenumber % 5 as int) AS elevel, cast(l_suppkey % 20 as int) AS car, cast(l_partkey % 9 as int) AS zipcode{extra}
 FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_orderkey % {row_mod} = 0"""
    full = f"SELECT *, CASE WHEN salary >= 75000 THEN cast(0 as double) ELSE 10000 + l_tax * 65000 / cast(0.08 as double) END AS commission FROM ({base}) b"
    f2 = "(age < 40 AND salary BETWEEN 50000 AND 100000) OR (age >= 40 AND age < 60 AND salary BETWEEN 75000 AND 125000) OR (age >= 60 AND salary BETWEEN 25000 AND 75000)"
    f7 = "cast(0.67 as double) * (salary + commission) - cast(0.2 as double) * loan - 20000 > 0"
    feats = ", ".join([*BASE, *pad])
    tid = "row_number() OVER (ORDER BY l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) - 1 AS tid, " if with_tid else ""
    return f"SELECT {tid}CASE WHEN {f2 if fn == 'f2' else f7} THEN 0 ELSE 1 END AS cls, {feats} FROM ({full}) t"


def train_schema(attrs: int = 8) -> TreeSchema:
    pad = list(pads(attrs))
    cat = {p for p in pad if int(p[3:]) % 2 == 0}
    return TreeSchema((*BASE, *pad), BASE_CAT | cat, ("A", "B"), BASE_CARDS | {p: 7 for p in cat})


def train(spark: SparkSession, sf_dir: str, fn: str, attrs: int = 8, row_mod: int = 1) -> tuple[DataFrame, TreeSchema]:
    """The encoded frame without row ids: a tree needs none, since the wide row routes itself."""
    views(spark, sf_dir, ("lineitem", "orders"))
    return spark.sql(train_sql(fn, attrs, row_mod)), train_schema(attrs)


def encode(df: DataFrame, cls: str, continuous: tuple[str, ...], categorical: tuple[str, ...]) -> tuple[DataFrame, TreeSchema]:
    """Any table as a training frame: classes and categories become dense codes by sorted value.

    Dictionaries are broadcast; their size is checked against MAX_CATEGORIES.  Timestamps become epoch
    microseconds, NaN becomes null and -0.0 becomes 0.0; rows without a class are left out.
    """
    types = dict(df.dtypes)
    out = df.where(F.col(cls).isNotNull())
    cards, cols = {}, []
    for c in (cls, *categorical):
        words = [r[0] for r in out.select(F.col(c).cast("string")).where(F.col(c).isNotNull()).distinct().orderBy(c).limit(MAX_CATEGORIES + 1).collect()]
        if len(words) > MAX_CATEGORIES:
            raise ValueError(f"{c} has more than {MAX_CATEGORIES} values; treat it as continuous or group it")
        cards[c] = len(words)
        lookup = F.array_position(F.array(*map(F.lit, words)), F.col(c).cast("string")) - 1 if words else F.lit(None)
        cols.append(lookup.cast("int").alias("cls" if c == cls else c))
        if c == cls:
            classes = tuple(words)
    for c in continuous:
        x = F.unix_micros(F.col(c).cast("timestamp")) if types[c].startswith("timestamp") else F.col(c)
        x = x.cast("double")
        cols.append(F.when(F.isnan(x), None).when(x == 0, F.lit(0.0)).otherwise(x).alias(c))
    cards.pop(cls)
    return out.select(*cols), TreeSchema((*continuous, *categorical), frozenset(categorical), classes, cards)


#: name -> (SQL over the given tables, class column, continuous, categorical)
NATURAL = {
    "lineitem": ("SELECT * FROM lineitem", "l_returnflag", ("l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_shipdate"), ("l_linestatus",)),
    "orders": ("SELECT * FROM orders", "o_orderstatus", ("o_totalprice", "o_orderdate"), ("o_orderpriority",)),
    "events": ("SELECT event_type, value, hour(ts) AS h, cast(get_json_object(props, '$.k') AS double) AS k FROM events", "event_type", ("value", "h", "k"), ()),
    "quality": ("SELECT quality, n_chars, size(split(text, ' ')) AS words, length(regexp_replace(text, '[^0-9]', '')) / length(text) AS digits, lang, source FROM documents JOIN labels USING (doc_id)", "quality", ("n_chars", "words", "digits"), ("lang", "source")),
    "toxic": ("SELECT toxic, n_chars, size(split(text, ' ')) AS words, length(regexp_replace(text, '[^0-9]', '')) / length(text) AS digits, lang, source FROM documents JOIN labels USING (doc_id)", "toxic", ("n_chars", "words", "digits"), ("lang", "source")),
    "embeddings": ("SELECT label, " + ", ".join(f"embedding[{i}] AS e{i}" for i in range(64)) + " FROM embeddings", "label", tuple(f"e{i}" for i in range(64)), ()),
    "conversations": ("SELECT role, turn, length(text) AS n, length(text) - length(replace(text, '?', '')) AS marks FROM conversations", "role", ("turn", "n", "marks"), ()),
    "pages": ("SELECT split(url, ':')[0] AS scheme, length(html) AS n, size(split(html, '<')) AS tags, size(split(html, '<a ')) AS links, size(split(url, '/')) AS depth FROM pages", "scheme", ("n", "tags", "links", "depth"), ()),
    "segment": ("SELECT c_mktsegment, c_acctbal, n_name, r_name, count(o_orderkey) AS n, coalesce(sum(cast(round(o_totalprice * 100) AS bigint)), 0) AS cents FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey LEFT JOIN orders ON o_custkey = c_custkey GROUP BY ALL", "c_mktsegment", ("c_acctbal", "n", "cents"), ("n_name", "r_name")),
    "part": ("SELECT p_type, p_size, p_retailprice, p_brand FROM part", "p_type", ("p_size", "p_retailprice"), ("p_brand",)),
    "passage": ("SELECT CASE WHEN hit THEN 1 ELSE 0 END AS cls0, n_chars, lang, source FROM (SELECT d.*, exists(SELECT 1 FROM benchmark b WHERE contains(d.text, b.text)) AS hit FROM documents d)", "cls0", ("n_chars",), ("lang", "source")),
}


def natural(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, TreeSchema]:
    views(spark, sf_dir)
    sql, cls, cont, cat = NATURAL[name]
    return encode(spark.sql(sql), cls, cont, cat)
