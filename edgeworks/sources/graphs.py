"""Edge tables taken from the relational tables. Every graph is ``src, dst, w`` (longs), distinct and without loops.

``w`` is 1 + (src + dst) mod 9 unless the graph has weights of its own.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from edgeworks.operators import layouts, nearest
from edgeworks.plans.session import reliable, table


def plain(pairs: DataFrame) -> DataFrame:
    """Distinct edges without loops and with the default weight."""
    return layouts.clean(pairs.select(F.col("src").cast("long"), F.col("dst").cast("long"))).withColumn("w", 1 + (F.col("src") + F.col("dst")) % 9)


def global_lead(df: DataFrame, order: list[str], value: str) -> DataFrame:
    """``df`` with ``next``: the value of the next row in a total order, without a single-partition window.

    Rows are range-sorted; inside a partition a window does it, and the driver sees each partition's first value to stitch.
    """
    placed = reliable(df.orderBy(*order).withColumn("__at", F.monotonically_increasing_id())).withColumn("__p", F.shiftright("__at", 33))
    firsts = sorted((r["p"], r["v"]) for r in placed.groupBy(F.col("__p").alias("p")).agg(F.min_by(value, "__at").alias("v")).collect())
    after = [(p, v) for (p, _), (_, v) in zip(firsts, firsts[1:], strict=False)]
    table_ = df.sparkSession.createDataFrame(after, f"__p long, __next {df.schema[value].dataType.simpleString()}")
    inside = F.lead(value).over(Window.partitionBy("__p").orderBy("__at"))
    return placed.withColumn("next", inside).join(F.broadcast(table_), "__p", "left").withColumn("next", F.coalesce("next", "__next")).drop("__at", "__p", "__next")


def _lead_graph(df: DataFrame, group: str, order: list[str], value: str) -> DataFrame:
    nxt = F.lead(value).over(Window.partitionBy(group).orderBy(*order))
    return plain(df.select(F.col(value).alias("src"), nxt.alias("dst")))


def parts(spark: SparkSession, d: str) -> DataFrame:
    """Part to the next part of its order."""
    df = table(spark, d, "lineitem", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")
    return _lead_graph(df, "l_orderkey", ["l_linenumber", "l_partkey", "l_suppkey"], "l_partkey")


def _bought(spark: SparkSession, d: str) -> DataFrame:
    o = table(spark, d, "orders", "o_orderkey", "o_custkey", "o_orderdate")
    li = table(spark, d, "lineitem", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity")
    return li.join(o, F.col("l_orderkey") == F.col("o_orderkey"))


def buyers(spark: SparkSession, d: str) -> DataFrame:
    """Customer to the next customer of the same part."""
    return _lead_graph(_bought(spark, d), "l_partkey", ["o_orderdate", "l_orderkey", "l_linenumber", "l_suppkey"], "o_custkey")


def users(spark: SparkSession, d: str) -> DataFrame:
    """User to the user of the next event."""
    ev = table(spark, d, "events", "event_id", "ts", "user_id")
    return plain(global_lead(ev, ["ts", "event_id"], "user_id").select(F.col("user_id").alias("src"), F.col("next").alias("dst")))


def chain(spark: SparkSession, d: str) -> DataFrame:
    """Event to the user's next event: many components, each a path."""
    return _lead_graph(table(spark, d, "events", "event_id", "ts", "user_id"), "user_id", ["ts", "event_id"], "event_id")


def road(spark: SparkSession, d: str, users_: int | None = 24, rung: int = 8) -> DataFrame:
    """A lattice of high diameter and degree 4 at most; both ways, weights are time gaps in milliseconds.

    Of the first ``users_`` ids, or of all users if that is None.
    """
    ev = table(spark, d, "events", "event_id", "ts", "user_id")
    if users_ is not None:
        ev = ev.filter(F.col("user_id") < users_)
    k = F.row_number().over(Window.partitionBy("user_id").orderBy("ts", "event_id")) - 1
    at = ev.select("user_id", "event_id", F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', ts) div 1000").alias("ms"), k.alias("k"))
    a, b = at.alias("a"), at.alias("b")
    gap = F.greatest(F.abs(F.col("a.ms") - F.col("b.ms")), F.lit(1)).alias("w")
    ends = [F.col("a.event_id").alias("src"), F.col("b.event_id").alias("dst"), gap]
    along = a.join(b, (F.col("a.user_id") == F.col("b.user_id")) & (F.col("a.k") + 1 == F.col("b.k"))).select(*ends)
    rungs = a.join(b, (F.col("a.user_id") + 1 == F.col("b.user_id")) & (F.col("a.k") == F.col("b.k")) & (F.col("a.k") % rung == F.col("a.user_id") * 5 % rung)).select(*ends)
    return layouts.clean(layouts.undirect(along.unionByName(rungs)))


def lattice(spark: SparkSession, d: str) -> DataFrame:
    """The road lattice over all users."""
    return road(spark, d, None)


PART_OFFSET = 10_000_000


def rate(spark: SparkSession, d: str) -> DataFrame:
    """Customer to part (offset ids) with a rating from 1 to 5."""
    score = (1 + F.sum("l_quantity").cast("long") % 5).alias("w")
    return _bought(spark, d).groupBy(F.col("o_custkey").alias("src"), (F.col("l_partkey") + PART_OFFSET).alias("dst")).agg(score)


def supply(spark: SparkSession, d: str) -> DataFrame:
    """Customer to supplier (offset ids) with the number of lines."""
    return _bought(spark, d).groupBy(F.col("o_custkey").alias("src"), (F.col("l_suppkey") + PART_OFFSET).alias("dst")).agg(F.count(F.lit(1)).alias("w"))


def word_pairs(spark: SparkSession, d: str) -> DataFrame:
    """``a, b, w``: each word of English texts with the next word, and how often."""
    docs = table(spark, d, "documents", "doc_id", "text", "lang").filter("lang = 'en'")
    tokens = docs.select(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0)).alias("t"))
    pair = F.explode(F.transform(F.slice("t", F.lit(2), F.greatest(F.size("t") - 1, F.lit(0))), lambda x, i: F.struct(F.get(F.col("t"), i).alias("a"), x.alias("b"))))
    return tokens.select(pair.alias("p")).select("p.a", "p.b").filter("a <> b").groupBy("a", "b").agg(F.count(F.lit(1)).alias("w"))


def word(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """A power-law graph with dense ids in word order, and its names ``token, id``."""
    pairs = reliable(word_pairs(spark, d))
    names = reliable(layouts.densify(pairs.select(F.explode(F.array("a", "b")).alias("token")), "token"))
    one, two = (names.select(F.col("token").alias(c), F.col("id").alias(i)) for c, i in (("a", "src"), ("b", "dst")))
    return pairs.join(one, "a").join(two, "b").select("src", "dst", "w"), names


def links(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """Page to each site-relative link target, with dense ids over page numbers and targets as text."""
    pages = table(spark, d, "pages", "page_id", "html")
    hit = pages.select(F.concat(F.lit("page:"), F.col("page_id").cast("string")).alias("a"), F.explode(F.regexp_extract_all("html", F.lit('href="/([A-Za-z]+)"'), F.lit(1))).alias("b")).distinct()
    hit = reliable(hit)
    names = reliable(layouts.densify(hit.select(F.explode(F.array("a", "b")).alias("token")), "token"))
    one, two = (names.select(F.col("token").alias(c), F.col("id").alias(i)) for c, i in (("a", "src"), ("b", "dst")))
    return plain(hit.join(one, "a").join(two, "b").select("src", "dst")), names


def regions(spark: SparkSession, d: str) -> DataFrame:
    """Supplier nation to customer nation, ``w`` lines traded; loops stay out."""
    s = table(spark, d, "supplier", "s_suppkey", "s_nationkey")
    c = table(spark, d, "customer", "c_custkey", "c_nationkey")
    j = _bought(spark, d).join(F.broadcast(s) if s.limit(100_001).count() <= 100_000 else s, F.col("l_suppkey") == F.col("s_suppkey")).join(c, F.col("o_custkey") == F.col("c_custkey"))
    return j.filter("s_nationkey <> c_nationkey").groupBy(F.col("s_nationkey").cast("long").alias("src"), F.col("c_nationkey").cast("long").alias("dst")).agg(F.count(F.lit(1)).alias("w"))


def near(spark: SparkSession, d: str, k: int = 3, block: int = 50) -> DataFrame:
    """Each vector's k best others of its block (ids of one run of ``block``) by integer inner product."""
    e = table(spark, d, "embeddings", "vec_id", "embedding").select("vec_id", F.transform("embedding", lambda x: F.floor(x.cast("double") * 64)).alias("v"), F.expr(f"vec_id div {block}").alias("b"))
    a, b = e.alias("a"), e.alias("b")
    score = F.aggregate(F.zip_with("a.v", "b.v", lambda x, y: x * y), F.lit(0).cast("long"), lambda s, x: s + x)
    pairs = a.join(b, (F.col("a.b") == F.col("b.b")) & (F.col("a.vec_id") != F.col("b.vec_id")))
    top = Window.partitionBy("src").orderBy(F.desc("w"), "dst")
    return pairs.select(F.col("a.vec_id").alias("src"), F.col("b.vec_id").alias("dst"), score.alias("w")).withColumn("r", F.row_number().over(top)).filter(F.col("r") <= k).drop("r")


def near_all(spark: SparkSession, d: str, k: int = 3) -> DataFrame:
    """Each vector's k best others of all vectors by integer inner product, least id on ties."""
    e = table(spark, d, "embeddings", "vec_id", "embedding")
    return nearest.best_others(e.select(F.col("vec_id").alias("id"), F.transform("embedding", lambda x: F.floor(x.cast("double") * 64)).alias("v")), k)


def _lcg(x: Column) -> Column:
    return (x * F.lit(1103515245).cast("long") + F.lit(12345).cast("long")) % F.lit(2147483648).cast("long")


def rmat(spark: SparkSession, n: int, edge_factor: int = 16, **quadrants) -> DataFrame:
    """2^n vertices and edge_factor * 2^n edges before cleaning, drawn for the numbers from 0."""
    return rmat_of(spark.range(edge_factor << n), n, **quadrants)


def rmat_of(ids: DataFrame, n: int, a: int = 570, b: int = 190, c: int = 190, seed: int = 42) -> DataFrame:
    """An edge between 2^n vertices for each ``id``: each bit picks a quadrant by integer draws that the id seeds.

    a, b, c are per mille; the fourth quadrant has the rest.
    """
    begin = F.pmod(F.pmod(F.col("id"), F.lit(2147483648)) * 7919 + seed, F.lit(2147483648))
    start = F.struct(_lcg(_lcg(begin)).alias("x"), F.lit(0).cast("long").alias("s"), F.lit(0).cast("long").alias("t"))

    def bit(acc: Column, _: Column) -> Column:
        x = _lcg(acc["x"])
        draw = F.shiftright(x, 11) % 1000  # the high bits; the low ones of such a generator are weak
        low = (draw >= a + b).cast("long")
        right = (((draw >= a) & (draw < a + b)) | (draw >= a + b + c)).cast("long")
        return F.struct(x.alias("x"), (acc["s"] * 2 + low).alias("s"), (acc["t"] * 2 + right).alias("t"))

    ends = F.aggregate(F.sequence(F.lit(1), F.lit(n)), start, bit)
    return ids.select(ends.alias("e")).select(F.col("e.s").alias("src"), F.col("e.t").alias("dst"))


def rmat_size(edges: int) -> int:
    """The bits of a vertex id where edges are 16 a vertex at least."""
    return max(1, (edges // 16).bit_length() - 1)


def rmat_events(spark: SparkSession, d: str) -> DataFrame:
    """An RMAT edge for each event, seeded by its id; vertices grow with the table."""
    ids = table(spark, d, "events", "event_id").select(F.col("event_id").alias("id"))
    return rmat_of(ids, rmat_size(ids.count()))


def rmat_doubling(spark: SparkSession, d: str) -> dict[int, DataFrame]:
    """The events dealt to four RMAT graphs, each of about twice the edges of the one before, by their bits."""
    ids = table(spark, d, "events", "event_id").select(F.col("event_id").alias("id"))
    least, deal = rmat_size(ids.count() // 15), F.pmod(F.col("id"), F.lit(15)) + 1
    return {least + k: rmat_of(ids.filter((deal >= 1 << k) & (deal < 2 << k)), least + k) for k in range(4)}


def size_of(edges: DataFrame) -> int:
    """Vertices up to the greatest id."""
    top = edges.agg(F.max(F.greatest("src", "dst"))).first()[0]
    return 0 if top is None else top + 1


def busiest(edges: DataFrame) -> int:
    """The vertex of most out-edges, least id on ties."""
    row = layouts.degrees(edges).orderBy(F.desc("deg"), "id").limit(1).collect()
    return row[0]["id"] if row else 0
