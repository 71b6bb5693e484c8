"""The user-defined surface: Arrow-batched kernels on vertex- or block-sized data. REGISTRY: name -> (query, SQL)."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgeworks.operators import layouts
from edgeworks.plans.oracles import EDGES, graph
from edgeworks.plans.session import reliable, table
from edgeworks.sources import graphs

REGISTRY: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str | None]] = {}
PARTS = EDGES["parts"]


def operator(sql: str | None):
    def add(f):
        REGISTRY[f"udf_{f.__name__}"] = (f, sql)
        return f

    return add


@operator("SELECT s_suppkey AS id, CAST(floor(s_acctbal * 100 + 0.5) AS BIGINT) % 97 AS bucket FROM supplier")
def scalar(spark, d):
    @F.pandas_udf("long")
    def bucket(x: pd.Series) -> pd.Series:
        return np.fmod(np.floor(x * 100 + 0.5), 97).astype("int64")

    return table(spark, d, "supplier").select(F.col("s_suppkey").alias("id"), bucket("s_acctbal").alias("bucket"))


def radix_kernel(keys: np.ndarray, passes: int) -> np.ndarray:
    """Order of ``keys`` by stable passes over 8-bit digits, lowest first."""
    order = np.arange(len(keys))
    for level in range(passes):
        digit = (keys[order] >> (8 * level)) & 255
        order = order[np.argsort(digit.astype(np.uint8), kind="stable")]
    return order


@operator(f"WITH e AS ({PARTS}) SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY dst) - 1 AS at FROM e")
def arrow_radix_sort(spark, d):
    """A digit-by-digit sort of each partition's batches, after a shuffle by source."""
    edges = graphs.parts(spark, d)

    def sort(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = [b for b in batches if b.num_rows]
        if not parts:
            return
        t = pa.Table.from_batches(parts)
        src, dst = t.column(0).to_numpy(), t.column(1).to_numpy()
        order = radix_kernel(dst, 8)
        order = order[radix_kernel(src[order], 8)]
        src, dst = src[order], dst[order]
        first = np.searchsorted(src, src)
        yield pa.RecordBatch.from_arrays([pa.array(src), pa.array(dst), pa.array(np.arange(len(src)) - first)], names=["src", "dst", "at"])

    return edges.select("src", "dst").repartition("src").mapInArrow(sort, "src long, dst long, at long")


@operator(f"WITH {graph('parts')} SELECT CAST(src * 8 // n AS INTEGER) AS row_id, count(*) AS edges, max(dst) - min(dst) AS spread FROM e, v GROUP BY 1")
def grouped_map(spark, d):
    edges = reliable(graphs.parts(spark, d))
    n = graphs.size_of(edges)

    def summary(pdf: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"row_id": [pdf["row_id"].iloc[0]], "edges": [len(pdf)], "spread": [pdf["dst"].max() - pdf["dst"].min()]})

    return edges.select(layouts.range_of("src", n, 8).alias("row_id"), "dst").groupBy("row_id").applyInPandas(summary, "row_id int, edges long, spread long")


@operator(f"WITH {graph('parts')} SELECT dst AS id, CAST(sum(w * (1 + src % 7)) AS BIGINT) AS y FROM e GROUP BY dst")
def cogrouped_cells(spark, d):
    """Cell by block of state: each row of cells meets the one block of x that it reads, as a sparse product."""
    edges = reliable(graphs.parts(spark, d))
    n = graphs.size_of(edges)
    cells = layouts.grid(edges, n, 8)
    state = spark.range(n).select("id", (1 + F.col("id") % 7).alias("x"), layouts.range_of("id", n, 8).alias("row_id"))

    def multiply(cell: pd.DataFrame, block: pd.DataFrame) -> pd.DataFrame:
        if not len(cell):
            return pd.DataFrame({"id": [], "y": []}, dtype="int64")
        x = block.set_index("id")["x"]
        product = cell["w"].to_numpy() * x.loc[cell["src"]].to_numpy()
        ids, inv = np.unique(cell["dst"].to_numpy(), return_inverse=True)
        return pd.DataFrame({"id": ids, "y": np.bincount(inv, weights=product).astype("int64")})

    part = cells.groupBy("row_id").cogroup(state.groupBy("row_id")).applyInPandas(multiply, "id long, y long")
    return part.groupBy("id").agg(F.sum("y").alias("y"))


@operator(f"WITH e AS ({PARTS}), g AS (SELECT src, count(*) AS deg FROM e GROUP BY src) SELECT src % 10 AS k, CAST(quantile_cont(deg, 0.5) AS DOUBLE) AS mid FROM g GROUP BY 1")
def grouped_median(spark, d):
    @F.pandas_udf("double")
    def median(x: pd.Series) -> float:
        return float(x.median())

    return layouts.degrees(graphs.parts(spark, d)).groupBy((F.col("id") % 10).alias("k")).agg(median("deg").alias("mid"))


def _places(lines):
    """A Python table function that unrolls each row's places."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="at: bigint")
    class Places:
        def eval(self, n: int):
            for i in range(1, n + 1):
                yield (i,)

    spark = lines.sparkSession
    spark.udtf.register("places", Places)
    lines.createOrReplaceTempView("udtf_lines")
    return spark.sql("SELECT l_orderkey AS id, p.at FROM udtf_lines, LATERAL places(l_linenumber) p")


@operator("SELECT l_orderkey AS id, unnest(range(1, l_linenumber + 1)) AS at FROM lineitem")
def table_function_all(spark, d):
    """Over every line."""
    return _places(table(spark, d, "lineitem", "l_orderkey", "l_linenumber"))


@operator(f"WITH {graph('parts')} SELECT CAST(src * 4 // n AS INTEGER) AS row_id, (src >> 8) & 255 AS digit, count(*) AS edges FROM e, v GROUP BY 1, 2")
def sql_function(spark, d):
    """Temporary SQL functions for cells and digits."""
    edges = reliable(graphs.parts(spark, d))
    n = graphs.size_of(edges)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION cell_of(id BIGINT, n BIGINT, p BIGINT) RETURNS INT RETURN CAST((id * p) DIV n AS INT)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION radix_digit(id BIGINT, i INT) RETURNS BIGINT RETURN shiftright(id, 8 * i) & 255L")
    edges.createOrReplaceTempView("function_edges")
    return spark.sql(f"SELECT cell_of(src, {n}L, 4L) AS row_id, radix_digit(src, 1) AS digit, count(*) AS edges FROM function_edges GROUP BY 1, 2")
