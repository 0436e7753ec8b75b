"""Matrices as tables of cells, from tables of any kind and from files."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

CELLS = "row bigint, col bigint, val bigint"
REAL_CELLS = "row bigint, col bigint, val double"


@dataclass(frozen=True)
class MatrixFrame:
    """Cells (row, col, val), one for each place at most; absent ones are zero. What multiplies them reads ``valid`` cells."""

    cells: DataFrame
    rows: int
    cols: int

    @property
    def valid(self) -> DataFrame:
        """The cells; one outside the shape or with a null in it is refused when it is met, by the plan that meets it."""
        inside = (F.col("row") >= 0) & (F.col("row") < self.rows) & (F.col("col") >= 0) & (F.col("col") < self.cols) & F.col("val").isNotNull()
        wrong = F.raise_error(F.concat(F.lit(f"no cell of a {self.rows} by {self.cols} matrix: "), F.to_json(F.struct("row", "col", "val"), {"ignoreNullFields": "false"})))
        # On both, since a join on either would else drop a null before it is looked at.
        checked = lambda c: F.when(inside, F.col(c)).otherwise(wrong.cast(self.cells.schema[c].dataType)).alias(c)
        return self.cells.select(*(checked(c) if c in ("row", "col") else c for c in self.cells.columns))

    def transpose(self) -> MatrixFrame:
        return MatrixFrame(self.cells.select(F.col("col").alias("row"), F.col("row").alias("col"), "val"), self.cols, self.rows)

    def padded(self, rows: int, cols: int) -> MatrixFrame:
        """The same cells in a shape that the given numbers of parts divide."""
        return MatrixFrame(self.cells, -(-self.rows // rows) * rows, -(-self.cols // cols) * cols)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def cells(df: DataFrame, row: Column, col: Column, val: Column, shape: tuple[int, int], zeros: bool = False) -> MatrixFrame:
    """Sums values by place; nulls and places outside the shape are refused when they are met. Sums of zero are left out unless asked for."""
    checked = lambda c, name, kind: F.coalesce(c.cast(kind), F.raise_error(F.lit(f"null {name} in a matrix")).cast(kind)).alias(name)
    rows = MatrixFrame(df.select(checked(row, "row", "long"), checked(col, "col", "long"), checked(val, "val", "long")), *shape).valid
    sums = rows.groupBy("row", "col").agg(F.sum("val").alias("val"))
    return MatrixFrame(sums if zeros else sums.filter("val <> 0"), *shape)


def extent(df: DataFrame, column: str) -> int:
    """One more than the largest value of a column of whole numbers, and 1 for a table without any."""
    return (df.agg(F.max(column)).first()[0] or 0) + 1


def from_arrays(df: DataFrame, id_col: str, array_col: str, shape: tuple[int, int], scale: int = 10_000) -> MatrixFrame:
    """A row for each array, its values scaled and rounded half up; a null array is a row of zeros, arrays of one id are summed."""
    rows = df.select(F.col(id_col).alias("row"), F.posexplode(array_col).alias("col", "x"))
    return cells(rows, F.col("row"), F.col("col"), quantised("x", scale), shape, zeros=True)


def quantised(column: str, scale: int) -> Column:
    return F.floor(F.col(column).cast("double") * scale + 0.5).cast("long")


def from_terms(df: DataFrame, id_col: str, text_col: str, terms: list[str], n_rows: int) -> MatrixFrame:
    """How often each term of a list stands in each text, as a whole word in lower case; texts of one id are taken together."""
    words = df.select(F.col(id_col).alias("row"), F.explode(F.split(F.lower(text_col), r"[^\p{L}]+")).alias("term"))
    numbered = df.sparkSession.createDataFrame([(t, i) for i, t in enumerate(terms)], "term string, col bigint")
    return cells(words.join(F.broadcast(numbered), "term"), F.col("row"), F.col("col"), F.lit(1), (n_rows, len(terms)))


def folded(spark: SparkSession, sf_dir: str, x: int, y: int, z: int) -> tuple[MatrixFrame, MatrixFrame]:
    """A and B of the experiments: quantities of lineitem, with keys folded to the wanted shape."""
    items = table(spark, sf_dir, "lineitem")
    a = cells(items, F.col("l_orderkey") % x, F.col("l_partkey") % z, F.col("l_quantity"), (x, z))
    b = cells(items, F.col("l_partkey") % z, (F.col("l_suppkey") * 7 + F.col("l_orderkey")) % y, F.col("l_quantity"), (z, y))
    return a, b


def read_cells(spark: SparkSession, path: str, fmt: str, schema: str = CELLS, **options) -> DataFrame:
    return spark.read.schema(schema).options(**options).format(fmt).load(path)


def read_matrix_market(spark: SparkSession, path: str) -> DataFrame:
    """Cells of a coordinate file: comments and the size line aside, lines are row, column (from 1) and value."""
    part = F.split(F.trim("value"), r"\s+")
    lines = spark.read.text(path).filter(~F.col("value").startswith("%") & (F.trim("value") != ""))
    numbered = lines.select(part.alias("p"), F.monotonically_increasing_id().alias("n"), F.input_file_name().alias("file"))
    first = numbered.groupBy("file").agg(F.min("n").alias("n"))
    body = numbered.join(F.broadcast(first), ["file", "n"], "left_anti")
    return body.select((F.get("p", F.lit(0)).cast("long") - 1).alias("row"), (F.get("p", F.lit(1)).cast("long") - 1).alias("col"), F.coalesce(F.get("p", F.lit(2)), F.lit("1")).cast("double").cast("long").alias("val"))


def read_dense_text(spark: SparkSession, path: str) -> DataFrame:
    """Cells of lines 'row: v v v ...'; zeros are left out."""
    lines = spark.read.text(path).filter(F.trim("value") != "")
    parts = F.split("value", ":")
    cells_ = lines.select(F.trim(F.get(parts, F.lit(0))).cast("long").alias("row"), F.posexplode(F.split(F.trim(F.get(parts, F.lit(1))), r"\s+")).alias("col", "v"))
    return cells_.select("row", F.col("col").cast("long").alias("col"), F.col("v").cast("long").alias("val")).filter("val <> 0")


def write_cells(df: DataFrame, path: str, fmt: str, **options) -> None:
    df.write.mode("overwrite").options(**options).format(fmt).save(path)


def write_blocks(blocks: DataFrame, path: str, by: tuple[str, ...] = ("bi", "bl")) -> None:
    """Parquet in a folder for each block, so that a filter on blocks reads only theirs."""
    blocks.repartition(*by).write.mode("overwrite").partitionBy(*by).parquet(path)


def register_generated(spark: SparkSession) -> None:
    """The data source 'generated_matrix': options kind (identity, reciprocal, random), rows, cols, seed, partitions."""
    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

    class Rows(InputPartition):
        def __init__(self, low: int, high: int):
            self.low, self.high = low, high

    class Reader(DataSourceReader):
        def __init__(self, options):
            self.kind, self.seed = options.get("kind", "identity"), int(options.get("seed", 1))
            self.rows, self.cols, self.parts = int(options["rows"]), int(options.get("cols", options["rows"])), int(options.get("partitions", 4))

        def partitions(self):
            step = max(1, -(-self.rows // self.parts))
            return [Rows(i, min(self.rows, i + step)) for i in range(0, self.rows, step)]

        def read(self, partition):
            import random

            for i in range(partition.low, partition.high):
                rng = random.Random(self.seed * 1_000_003 + i)
                for j in range(self.cols):
                    v = {"identity": lambda i=i, j=j: int(i == j), "reciprocal": lambda i=i, j=j: 1_000_000 // (i + j + 1), "random": lambda rng=rng: rng.randrange(-9, 10)}[self.kind]()
                    if v:
                        yield (i, j, v)

    class Generated(DataSource):
        @classmethod
        def name(cls):
            return "generated_matrix"

        def schema(self):
            return CELLS

        def reader(self, schema):
            return Reader(self.options)

    spark.dataSource.register(Generated)
