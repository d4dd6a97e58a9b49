"""Sources of relations, baskets, graphs and planted data, and sinks for models."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

NONE = "∅"


def load(spark: SparkSession, sf_dir: str, name: str, kind: str = "parquet") -> DataFrame:
    """A table by name; kinds are those of spark.read (parquet, csv, json, orc, text)."""
    reader = spark.read.format(kind)
    return (reader.option("header", "true") if kind == "csv" else reader).load(f"{sf_dir}/{name}.{kind}")


def as_relation(df: DataFrame, attrs: list[str], key: str, label: str | None = None, nulls: str = "value") -> DataFrame:
    """(tid, attributes as strings, label): nulls become a value of their own, or their rows go (nulls='drop')."""
    if not attrs:
        raise ValueError("a relation needs an attribute")
    cast = [F.col(a).cast("string") for a in attrs]
    columns = [(F.coalesce(c, F.lit(NONE)) if nulls == "value" else c).alias(a) for a, c in zip(attrs, cast)]
    out = df.select(F.col(key).alias("tid"), *columns, *([F.col(label).cast("string").alias("label")] if label else []))
    return out.dropna(subset=attrs) if nulls == "drop" else out


def as_baskets(df: DataFrame, key: str, item: str) -> DataFrame:
    """(tid, items): the distinct items of each key; rows with a null item add nothing."""
    return df.where(F.col(item).isNotNull()).groupBy(F.col(key).alias("tid")).agg(F.array_sort(F.collect_set(F.col(item).cast("string"))).alias("items"))


def min_support(df: DataFrame, column: str, least: int) -> DataFrame:
    """Rows whose value in `column` occurs `least` times or more."""
    return df.join(df.groupBy(column).count().where(F.col("count") >= least).select(column), column, "left_semi")


def copy_if_null(df: DataFrame, to: str, source: str) -> DataFrame:
    return df.withColumn(to, F.coalesce(to, source))


def bucketize(value: Column, edges: list[float]) -> Column:
    """Number of the half-open interval [edge, next edge) that holds the value, as a string; -1 below the first."""
    out = F.lit(-1)
    for k, x in enumerate(edges):
        out = F.when(value >= x, k).otherwise(out)
    return F.when(value.isNotNull(), out).cast("string")


def orders_relation(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_orderstatus", "o_orderpriority", F.quarter("o_orderdate").alias("quarter"))
    return as_relation(orders, ["o_orderstatus", "o_orderpriority", "quarter"], "o_orderkey")


def star(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row for each line: brand, type, segment, nation, priority."""
    t = {x: load(spark, sf_dir, x) for x in ("lineitem", "orders", "part", "customer", "nation")}
    joined = (
        t["lineitem"].select("l_orderkey", "l_partkey")
        .join(t["orders"].select("o_orderkey", "o_custkey", "o_orderpriority"), F.col("l_orderkey") == F.col("o_orderkey"))
        .join(t["part"].select("p_partkey", "p_brand", "p_type"), F.col("l_partkey") == F.col("p_partkey"))
        .join(t["customer"].select("c_custkey", "c_mktsegment", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
        .join(t["nation"].select("n_nationkey", "n_name"), F.col("c_nationkey") == F.col("n_nationkey"))
    )
    return joined.select("p_brand", "p_type", "c_mktsegment", "n_name", "o_orderpriority")


def order_baskets(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").join(load(spark, sf_dir, "part").select("p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey"))
    return as_baskets(lines, "l_orderkey", "p_brand")


def hub_edges(pages: DataFrame) -> DataFrame:
    """Distinct (src host, dst path) of the relative links of each page."""
    host = F.regexp_extract("url", r"^[a-z]+://([^/]+)", 1)
    links = F.regexp_extract_all("html", F.lit(r'href="(/[^"]*)"'), 1)
    return pages.select(host.alias("src"), F.explode(links).alias("dst")).distinct()


def degree_filter(edges: DataFrame, least: int) -> DataFrame:
    """Edges between sources and targets that keep more than `least` edges each; repeated until nothing changes, however
    many rounds that takes."""
    from infoclust.storage import settled, unsettled

    edges = settled(edges, "edges")
    before, now = -1, edges.count()
    while now != before:
        for side in ("src", "dst"):
            left = settled(edges.join(edges.groupBy(side).count().where(F.col("count") > least).select(side), side, "left_semi").select("src", "dst"), "edges")
            unsettled(edges)
            edges = left
        before, now = now, edges.count()
    return edges


def sentence_tuples(docs: DataFrame, langs: tuple[str, ...] = ("en", "fr")) -> DataFrame:
    """(doc_id, s, w1, w2, w3, w4): first, second, third and last word of the sentences of four words or more."""
    rows = docs.where(F.col("lang").isin(*langs)).select("doc_id", "lang", F.posexplode(F.split(F.lower("text"), r"[.\n]")).alias("s", "sentence"))
    rows = rows.select("doc_id", "lang", "s", F.array_remove(F.split("sentence", r"[^\p{L}]+"), "").alias("w")).where(F.size("w") >= 4)
    return rows.select("doc_id", "lang", "s", F.col("w")[0].alias("w1"), F.col("w")[1].alias("w2"), F.col("w")[2].alias("w3"), F.element_at("w", -1).alias("w4"))


def text_flags(docs: DataFrame, labels: DataFrame, items: DataFrame | None = None) -> DataFrame:
    """(doc_id, sixteen y/n flags of the text, quality): null where a text has under forty characters."""
    # A column each, as an expression that stands inside several flags would be computed for each of them.
    rows = docs.join(labels.select("doc_id", "quality"), "doc_id").select("doc_id", "quality", "text", F.lower("text").alias("low"))
    rows = rows.withColumn("words", F.array_remove(F.split("low", r"[^\p{L}]+"), ""))
    t, low, words = F.col("text"), F.col("low"), F.col("words")
    tests = {
        "symbols": t.rlike(r"[^\p{L}\p{N}\s]{4}"), "same_line": F.size(F.split(t, "\n")) > F.size(F.array_distinct(F.split(t, "\n"))),
        "repeats": 2 * F.size(F.array_distinct(words)) < F.size(words), "capitals": t.rlike(r"\p{Lu}{4}"), "long_words": F.length(F.regexp_replace(t, r"[^\p{L}]", "")) > 7 * F.size(words),
        "digits": t.rlike(r"[0-9]"), "at": t.contains("@"), "lines": t.contains("\n"), "licence": low.contains("license"), "secret": low.rlike("key|token|secret"),
        "exclaims": t.contains("!"), "short": F.size(words) < 100, "long": F.size(words) > 1000, "stopwords": F.size(F.filter(words, lambda w: F.length(w) <= 3)) * 2 > F.size(words),
        "markup": t.rlike(r"[<>{}|]"), "questions": t.contains("?"),
    }
    flag = lambda c: F.when(F.length(t) >= 40, F.when(c, "y").otherwise("n"))
    return rows.select("doc_id", *[flag(c).alias(n) for n, c in tests.items()], F.col("quality").cast("string").alias("quality"))


# --- planted classes ------------------------------------------------------------------------------------------

PRIME = 2147483647


def domain(a: int) -> int:
    """Number of values of attribute a: 20 to 40."""
    u = (a * 48271 + 901 * 40692 + 11) % PRIME
    for c in (16807, 39373):
        u = (u * u + u * c + 901) % PRIME
    return 20 + u % 21


def planted(rows: DataFrame, m: int = 10, k: int = 5, rules: int = 3, noise: float = 0.1, key: str = "id") -> DataFrame:
    """(id, a0 .. a(m-1), cls): each class fixes `rules` attributes, a share of cells is drawn anew.

    A class owns a combination of rule values: one injective value for each while k is at most 20, mixed radix beyond.
    """
    streams = [1, *(base + a for a in range(m) for base in (100, 300, 500))]
    x = F.col(key).cast("long")
    # A projection for each round: an expression that repeats what is below it would double in size with each.
    rows = rows.select(x.alias("id"), *[F.pmod(F.pmod(x, F.lit(PRIME)) * 48271 + (s * 40692 + 11), F.lit(PRIME)).alias(f"u{s}") for s in streams])
    for c in (16807, 39373):
        rows = rows.select("id", *[F.pmod(F.col(f"u{s}") * (F.col(f"u{s}") + c) + s, F.lit(PRIME)).alias(f"u{s}") for s in streams])
    rows = rows.select("id", *[F.floor(F.col(f"u{s}") / 256).alias(f"u{s}") for s in streams]).withColumn("c", F.pmod(F.col("u1"), F.lit(k)))
    cls, columns = F.col("c"), []
    for a in range(m):
        d = domain(a)
        if a < rules:
            q = 5 if d % 7 == 0 else 7
            part = cls if k <= 20 else F.pmod(F.floor(cls / 20**a) if a else cls, F.lit(20)) + (0 if a == 0 else F.pmod(cls, F.lit(7)))
            value = F.pmod(part * q + 3 * a, F.lit(d))
        else:
            value = F.pmod(F.col(f"u{100 + a}"), F.lit(d))
        flip = F.pmod(F.col(f"u{500 + a}"), F.lit(1000)) < int(1000 * noise)
        columns.append(F.when(flip, F.pmod(F.col(f"u{300 + a}"), F.lit(d))).otherwise(value).cast("string").alias(f"a{a}"))
    return rows.select("id", *columns, cls.cast("string").alias("cls"))


def planted_range(spark: SparkSession, n: int, **options) -> DataFrame:
    return planted(spark.range(n), **options)


def register_planted(spark: SparkSession) -> None:
    """spark.read.format('planted').option('n', ..).option('m', ..).option('k', ..).load(): the same rows as a data source."""
    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

    class Reader(DataSourceReader):
        def __init__(self, options):
            self.n, self.m, self.k, self.parts = (int(options.get(x, y)) for x, y in (("n", 1000), ("m", 10), ("k", 5), ("parts", 8)))

        def partitions(self):
            step = -(-self.n // self.parts)
            return [InputPartition((a, min(a + step, self.n))) for a in range(0, self.n, step)]

        def read(self, partition):
            def u(x, s):
                u = ((x % PRIME) * 48271 + s * 40692 + 11) % PRIME
                for c in (16807, 39373):
                    u = (u * u + u * c + s) % PRIME
                return u // 256

            for x in range(*partition.value):
                cls = u(x, 1) % self.k
                row = [x]
                for a in range(self.m):
                    d = domain(a)
                    v = (cls * (5 if d % 7 == 0 else 7) + 3 * a) % d if a < 3 else u(x, 100 + a) % d
                    row.append(str(u(x, 300 + a) % d if u(x, 500 + a) % 1000 < 100 else v))
                yield (*row, str(cls))

    class Planted(DataSource):
        @classmethod
        def name(cls):
            return "planted"

        def schema(self):
            return "id bigint, " + ", ".join(f"a{a} string" for a in range(int(self.options.get("m", 10)))) + ", cls string"

        def reader(self, schema):
            return Reader(self.options)

    spark.dataSource.register(Planted)


def write_partitioned(asg: DataFrame, path: str, by: str = "cid") -> None:
    """An assignment as Parquet, a folder for each cluster, so that reads of one cluster prune the others."""
    asg.write.mode("overwrite").partitionBy(by).parquet(path)
