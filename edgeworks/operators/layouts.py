"""Layouts of an edge table and the builders that make them.

Edges are ``src, dst, w`` (longs). Lists are ``id, chunk, deg, nbrs array<struct<nbr,w>>``: a hub's list is
cut into chunks, so no row grows with a degree. Ids are dense from 0 where ranges are computed from them.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from edgeworks.plans.session import reliable


def clean(edges: DataFrame) -> DataFrame:
    """Distinct edges without loops; ends are never null."""
    return edges.filter("src is not null and dst is not null and src <> dst").dropDuplicates(["src", "dst"])


def undirect(edges: DataFrame) -> DataFrame:
    """Each edge both ways, in one pass and without a build; not deduplicated."""
    return edges.select(F.inline(F.array(F.struct("src", "dst", "w"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))))


def reverse(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w")


def degrees(edges: DataFrame, end: str = "src") -> DataFrame:
    return edges.groupBy(F.col(end).alias("id")).agg(F.count(F.lit(1)).alias("deg"))


def densify(keys: DataFrame, column: str) -> DataFrame:
    """``column, id``: distinct values numbered from 0 in their order, without a global window.

    A range sort fixes the order; the driver sees one count per partition.
    """
    placed = reliable(keys.select(column).distinct().orderBy(column).select(column, F.monotonically_increasing_id().alias("__at")))
    part = F.shiftright("__at", 33)
    counts = sorted((r["p"], r["n"]) for r in placed.groupBy(part.alias("p")).agg(F.count(F.lit(1)).alias("n")).collect())
    offsets, total = [], 0
    for p, n in counts:
        offsets.append((p, total))
        total += n
    table = keys.sparkSession.createDataFrame(offsets, "p long, first long")
    return placed.join(F.broadcast(table), part == F.col("p")).select(column, (F.col("first") + F.col("__at") - F.shiftleft("p", 33)).alias("id"))


def radix_passes(n_vertices: int, bits: int = 8) -> int:
    """Digits of ``bits`` that tell n_vertices ids apart."""
    return max(1, -(-max(1, (n_vertices - 1).bit_length()) // bits))


def radix_digit(column: Column | str, level: int, bits: int = 8) -> Column:
    """Digit ``level`` (0 is the lowest)."""
    col = F.col(column) if isinstance(column, str) else column
    return F.shiftright(col, bits * level).bitwiseAND((1 << bits) - 1)


def _listed(edges: DataFrame, by: list[str], owner: list[str]) -> DataFrame:
    """Lists of edges that have a place in theirs (``at``); a place decides the chunk that an edge is in."""
    items = F.sort_array(F.collect_list(F.struct("at", F.col("dst").alias("nbr"), "w")))  # array_sort would compare by a lambda
    out = edges.groupBy(*owner, F.col("src").alias("id"), *by).agg(items.alias("nbrs"))
    out = out.withColumn("nbrs", F.transform("nbrs", lambda x: F.struct(x["nbr"].alias("nbr"), x["w"].alias("w"))))
    return out.withColumn("deg", F.size("nbrs").cast("long"))


def _arrived(edges: DataFrame, far: Callable[[str], Column] | None = None) -> DataFrame:
    """With ``at``: the order in which edges arrive (their task and row), those with a local end first if ``far`` says whose each id is."""
    if "at" in edges.columns:
        return edges
    at = F.monotonically_increasing_id()
    if far is not None:
        at = F.struct((far("src") != far("dst")).alias("remote"), at.alias("row"))
    return edges.withColumn("at", at)


def build_dynamic(edges: DataFrame, chunk: int = 65_536, owner: list[str] = (), parts: int | None = None) -> DataFrame:
    """Grow lists as edges arrive. A partial list holds what one task saw of a vertex within ``chunk`` rows, so a hub is in many."""
    salted = _arrived(edges).withColumn("chunk", F.expr(f"monotonically_increasing_id() div {chunk}L"))
    return _renumbered(_listed(salted, ["chunk"], list(owner)), chunk, list(owner))


def _renumbered(lists: DataFrame, chunk: int, owner: list[str]) -> DataFrame:
    """Join the partial lists of a vertex and cut them anew at ``chunk``, by running totals of their lengths."""
    key = [*owner, "id"]
    turn = Window.partitionBy(*key).orderBy("chunk")
    placed = lists.withColumn("from", F.sum("deg").over(turn.rowsBetween(Window.unboundedPreceding, 0)) - F.col("deg"))
    cut = placed.select(*key, "from", "nbrs", F.explode(F.sequence(F.floor(F.col("from") / chunk), F.floor((F.col("from") + F.col("deg") - 1) / chunk))).alias("chunk"))
    part = F.slice("nbrs", F.greatest(F.col("chunk") * chunk - F.col("from"), F.lit(0)).cast("int") + 1, F.lit(chunk))
    limit = F.slice(part, F.lit(1), (F.col("chunk") * chunk + chunk - F.greatest(F.col("from"), F.col("chunk") * chunk)).cast("int"))
    joined = cut.withColumn("part", limit).groupBy(*key, F.col("chunk").cast("int").alias("chunk")).agg(F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("from", "part"))), lambda x: x["part"])).alias("nbrs"))
    return joined.select(*key, "chunk", F.size("nbrs").cast("long").alias("deg"), "nbrs")


def build_count_sort(edges: DataFrame, chunk: int = 65_536, owner: list[str] = (), parts: int | None = None) -> DataFrame:
    """Two passes over the edges: the first counts each vertex's edges in each task and turns the counts into offsets,
    the second puts each edge at its task's offset plus its turn there. No task sees a whole hub.
    """
    key = [*owner, "src"]
    seen = reliable(_arrived(edges).withColumn("task", F.spark_partition_id()))
    counts = seen.groupBy(*key, "task").agg(F.count(F.lit(1)).alias("n"))
    ahead = Window.partitionBy(*key).orderBy("task")
    offsets = counts.select(*key, "task", (F.sum("n").over(ahead) - F.col("n")).alias("offset"))
    turn = Window.partitionBy(*key, "task").orderBy("at")
    placed = seen.withColumn("turn", F.row_number().over(turn) - 1).join(offsets, [*key, "task"]).withColumn("at", F.col("offset") + F.col("turn"))
    return _listed(placed.withColumn("chunk", F.expr(f"cast(at div {chunk}L as int)")), ["chunk"], list(owner)).select(*owner, "id", "chunk", "deg", "nbrs")


def build_radix(edges: DataFrame, chunk: int = 65_536, owner: list[str] = (), parts: int | None = None) -> DataFrame:
    """Top digits choose the partition (a range shuffle, or the owner's), lower digits the place in it (a radix sort on the prefix).

    The sorted runs become lists without another shuffle; neighbours keep the order in which they arrived.
    """
    n = parts or int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    edges = _arrived(edges)
    placed = edges.repartitionById(n, F.col("owner")) if owner else edges.repartitionByRange(n, "src")
    rank = Window.partitionBy(*owner, "src").orderBy("at")
    at = placed.withColumn("at", (F.row_number().over(rank) - 1).cast("long"))
    return _listed(at.withColumn("chunk", F.expr(f"cast(at div {chunk}L as int)")), ["chunk"], list(owner)).select(*owner, "id", "chunk", "deg", "nbrs")


BUILD = {"dynamic": build_dynamic, "count_sort": build_count_sort, "radix": build_radix}


def adjacency(
    edges: DataFrame, direction: str = "out", builder: str = "radix", sorted_lists: bool = False, chunk: int = 65_536,
    owner: Column | None = None, parts: int | None = None, far: Callable[[str], Column] | None = None,
) -> DataFrame:
    """Lists of out-neighbours, or of in-neighbours, or both in one row (``outs, ins``); in the order of arrival unless sorted.

    With ``owner`` (a number below ``parts`` for each edge) lists lie in the partition that the added column ``owner`` names.
    """
    if direction == "both":
        side = lambda d, name: adjacency(edges, d, builder, sorted_lists, chunk).groupBy("id").agg(
            F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("chunk", "nbrs"))), lambda x: x["nbrs"])).alias(name))
        return side("out", "outs").join(side("in", "ins"), "id", "full_outer")
    turned = _arrived(edges if direction == "out" else reverse(edges), far)
    keys = []
    if owner is not None:
        turned, keys = turned.withColumn("owner", owner), ["owner"]
    lists = BUILD[builder](turned, chunk, keys, parts)
    if owner is not None and builder != "radix":
        lists = lists.repartitionById(parts, F.col("owner"))
    return lists.withColumn("nbrs", F.sort_array("nbrs")) if sorted_lists else lists


def csr(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """``id, offset, deg`` and ``pos, src, dst``: one flat sorted edge table with each vertex's first place in it.

    Places come from partition totals (one number per partition on the driver) and windows inside vertices.
    """
    placed = reliable(edges.orderBy("src", "dst").select("src", "dst", F.monotonically_increasing_id().alias("at")))
    part = F.shiftright("at", 33)
    totals, offsets, total = sorted((r["p"], r["n"]) for r in placed.groupBy(part.alias("p")).agg(F.count(F.lit(1)).alias("n")).collect()), [], 0
    for p, n in totals:
        offsets.append((p, total))
        total += n
    table = F.broadcast(edges.sparkSession.createDataFrame(offsets, "p long, first long"))
    flat = placed.join(table, part == F.col("p")).select((F.col("first") + F.col("at") - F.shiftleft("p", 33)).alias("pos"), "src", "dst")
    return flat.groupBy(F.col("src").alias("id")).agg(F.min("pos").alias("offset"), F.count(F.lit(1)).alias("deg")), flat


def range_of(column: str, n_vertices: int, ranges: int) -> Column:
    """Which of ``ranges`` equal id ranges; right also where n_vertices is not a multiple."""
    return F.expr(f"cast(({column} * {ranges}L) div {max(1, n_vertices)}L as int)")


def grid(edges: DataFrame, n_vertices: int, ranges: int = 256, owner: Column | str | None = None, parts: int | None = None, width: int | None = None, builder: str = "radix") -> DataFrame:
    """``row_id, col_id, src, dst, w``: cells by source and destination range; ``width`` fixes the ids of a range instead of their number.

    With ``owner`` (``col``, ``row`` or a number below ``parts`` for each edge) edges lie in the partition that the added
    column ``owner`` names. ``dynamic`` appends cells as edges arrive, unsorted.
    """
    if width:
        cell = edges.withColumns({"row_id": F.expr(f"cast(src div {width}L as int)"), "col_id": F.expr(f"cast(dst div {width}L as int)")})
    else:
        cell = edges.withColumns({"row_id": range_of("src", n_vertices, ranges), "col_id": range_of("dst", n_vertices, ranges)})
    cell = cell.select("row_id", "col_id", "src", "dst", "w")
    n = parts or int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    if isinstance(owner, str):
        sides = ranges if not width else max(1, -(-n_vertices // width))
        owner = F.expr(f"cast(({owner}_id * {n}L) div {sides}L as int)")
    if owner is not None:
        cell = cell.withColumn("owner", owner).repartitionById(n, F.col("owner"))
    elif builder == "radix":
        cell = cell.repartitionByRange(n, "row_id", "col_id")
    return cell.sortWithinPartitions("row_id", "col_id") if builder == "radix" else cell
