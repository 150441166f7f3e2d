"""Grids made of the given tables.

A source names its tables, two integer axes and an aggregate, as expressions that Spark and DuckDB both read; where the two differ, the pair
(spark, duckdb) is given. Money is summed as decimal, so that both get the same bits.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from wavegrid.operators.sweeps import CELLS, cells_to_rows, rows_to_cells  # noqa: F401

Both = str | tuple[str, str]


def pick(x: Both, duck: bool) -> str:
    return x if isinstance(x, str) else x[duck]


MONEY = "cast(sum(cast({} as decimal(18,2))) as double)"


@dataclass(frozen=True)
class GridSource:
    name: str
    tables: tuple[str, ...]
    i: Both
    j: Both
    v: Both
    ni: Both  # least extent, as an expression over the axes (m_i, m_j are the largest indices); cells beyond it make the grid larger
    nj: Both
    where: str = "true"
    grid: Both = "'all'"

    def sparse_sql(self, duck: bool = True) -> str:
        return (f"SELECT {pick(self.grid, duck)} AS grid_id, cast({pick(self.i, duck)} AS bigint) AS i, cast({pick(self.j, duck)} AS bigint) AS j, {pick(self.v, duck)} AS v "
                f"FROM {', '.join(self.tables)} WHERE {self.where} GROUP BY 1, 2, 3")

    def dense_sql(self, duck: bool = True) -> str:
        if not duck:
            return self._filled_sql()
        axis = lambda n: f"SELECT unnest(range({n})) AS x"
        return (f"WITH s AS ({self.sparse_sql(duck)}), e AS (SELECT greatest({pick(self.ni, duck)}, m_i + 1) AS ni, greatest({pick(self.nj, duck)}, m_j + 1) AS nj FROM (SELECT max(i) AS m_i, max(j) AS m_j FROM s) q), "
                f"ai AS ({axis('ni')} FROM e), aj AS ({axis('nj')} FROM e), gg AS (SELECT DISTINCT grid_id FROM s) "
                "SELECT gg.grid_id, cast(ai.x AS bigint) AS i, cast(aj.x AS bigint) AS j, coalesce(s.v, cast(0 AS double)) AS v "
                "FROM gg CROSS JOIN ai CROSS JOIN aj LEFT JOIN s ON s.grid_id = gg.grid_id AND s.i = ai.x AND s.j = aj.x")

    def _filled_sql(self) -> str:
        """The same cells for Spark: only present cells and one mark a row are shuffled; each then stands for the absent cells up to the next one of its row."""
        per = f"SELECT {pick(self.grid, False)} AS grid_id, max(cast({pick(self.i, False)} AS bigint)) AS m_i, max(cast({pick(self.j, False)} AS bigint)) AS m_j FROM {', '.join(self.tables)} WHERE {self.where} GROUP BY 1"
        return (f"WITH gg AS ({per}), e AS (SELECT greatest({pick(self.ni, False)}, m_i + 1) AS ni, greatest({pick(self.nj, False)}, m_j + 1) AS nj FROM (SELECT max(m_i) AS m_i, max(m_j) AS m_j FROM gg) q), "
                f"s AS (SELECT * FROM ({self.sparse_sql(False)}) c WHERE grid_id IS NOT NULL AND i >= 0 AND j >= 0), "
                "marks AS (SELECT /*+ BROADCAST(e) */ grid_id, explode(sequence(0L, ni - 1L)) AS i, -1L AS j, cast(null AS double) AS v FROM gg CROSS JOIN e WHERE ni > 0), "
                "ends AS (SELECT grid_id, i, j, v, lead(j) OVER (PARTITION BY grid_id, i ORDER BY j) AS next FROM (SELECT * FROM s UNION ALL SELECT * FROM marks) a), "
                "runs AS (SELECT /*+ BROADCAST(e) */ grid_id, i, j, v, explode(sequence(j, coalesce(next, nj) - 1L)) AS x FROM ends CROSS JOIN e) "
                "SELECT grid_id, i, x AS j, coalesce(if(x = j, v, null), cast(0 AS double)) AS v FROM runs WHERE x >= 0")

    def dense_from(self, cells: str = "s") -> str:
        return self.dense_sql()


GRIDS = {g.name: g for g in (
    GridSource("g1", ("events",), "extract(day from ts) - 1", "extract(hour from ts)", MONEY.format("value"), "30", "24"),
    GridSource("g2", ("events",), "(extract(day from ts) - 1) * 24 + extract(hour from ts)", "user_id", MONEY.format("value"), "720", "m_j + 1"),
    GridSource("g3", ("lineitem",), ("floor(datediff(l_shipdate, date'1995-01-02') / 7)", "datediff('day', DATE '1995-01-02', cast(l_shipdate AS date)) // 7"), "l_suppkey - 1", MONEY.format("l_extendedprice"), "m_i + 1", "m_j + 1"),
    GridSource("g4", ("lineitem",), "cast(l_quantity AS bigint) - 1", "cast(round(l_discount * 100) AS bigint)", "cast(count(*) AS double)", "50", "11"),
    GridSource("g5", ("part",), "p_size - 1", "cast(substr(p_brand, 7) AS bigint) - 1", MONEY.format("p_retailprice"), "50", "25"),
    GridSource("g7", ("orders", "customer", "nation"), "(extract(year from o_orderdate) - 1995) * 12 + extract(month from o_orderdate) - 1", "n_nationkey", MONEY.format("o_totalprice"), "80", "25", "o_custkey = c_custkey AND c_nationkey = n_nationkey"),
    GridSource("g8", ("lineitem",), "(extract(year from l_shipdate) - 1995) * 12 + extract(month from l_shipdate) - 1", "cast(round(l_discount * 100) AS bigint)", MONEY.format("l_quantity"), "83", "11", grid=("cast(l_suppkey AS string)", "cast(l_suppkey AS varchar)")),
    GridSource("g9", ("events",), "(extract(day from ts) - 1) * 24 + extract(hour from ts)", "user_id % 32", "cast(count(*) AS double)", "720", "32", grid="event_type"),
    GridSource("g12", ("conversations",), "conv_id", "turn", "cast(sum(char_length(text)) AS double)", "m_i + 1", "m_j + 1"),
    GridSource("g13c", ("labels", "documents"), "2 * quality + toxic", "CASE lang WHEN 'de' THEN 0 WHEN 'en' THEN 1 WHEN 'es' THEN 2 ELSE 3 END", "cast(count(*) AS double)", "4", "4", "labels.doc_id = documents.doc_id"),
    GridSource("g14", ("customer", "nation"), "n_nationkey", "CASE c_mktsegment WHEN 'AUTOMOBILE' THEN 0 WHEN 'BUILDING' THEN 1 WHEN 'FURNITURE' THEN 2 WHEN 'HOUSEHOLD' THEN 3 ELSE 4 END", MONEY.format("c_acctbal"), "25", "5", "c_nationkey = n_nationkey"),
)}


def load_tables(spark: SparkSession, sf_dir: str, *names: str) -> dict[str, DataFrame]:
    return {n: spark.read.parquet(f"{sf_dir}/{n}.parquet") for n in names}


def grid_cells(spark: SparkSession, sf_dir: str, name: str, dense: bool = True) -> DataFrame:
    """Cells of a grid; dense: absent cells are 0. Only the columns that the axes and the aggregate name are scanned."""
    g = GRIDS[name]
    tables = load_tables(spark, sf_dir, *g.tables)
    return spark.sql(_bound(g.dense_sql(False) if dense else g.sparse_sql(False), g.tables), **{t: df for t, df in tables.items()})


def grid_extent(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One row (ni, nj): the extent of the cells that a grid's tables name, null without any. Nothing is grouped."""
    g = GRIDS[name]
    sql = f"SELECT max(cast({pick(g.i, False)} AS bigint)) + 1 AS ni, max(cast({pick(g.j, False)} AS bigint)) + 1 AS nj FROM {', '.join(g.tables)} WHERE {g.where}"
    return spark.sql(_bound(sql, g.tables), **load_tables(spark, sf_dir, *g.tables))


def _bound(sql: str, tables: tuple[str, ...]) -> str:
    """Table names become parameters of spark.sql, with the table's name as alias."""
    head = f"FROM {', '.join(tables)} WHERE"
    return sql.replace(head, "FROM " + ", ".join(f"{{{t}}} AS {t}" for t in tables) + " WHERE")


def grid_rows(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return cells_to_rows(grid_cells(spark, sf_dir, name))


def extent(cells: DataFrame) -> tuple[int, int]:
    r = cells.agg(F.max("i"), F.max("j")).first()
    return (r[0] + 1, r[1] + 1) if r[0] is not None else (0, 0)


def synthetic_cells(spark: SparkSession, ni: int, nj: int) -> DataFrame:
    """A grid of dyadic values that needs no shuffle."""
    ids = spark.range(ni * nj)
    i, j = F.floor(F.col("id") / nj), F.col("id") % nj
    return ids.select(F.lit("all").alias("grid_id"), i.alias("i"), j.alias("j"), (((i * 131 + j * 17) % 1009) / 8.0).alias("v"))


def synthetic_sql(ni: int, nj: int) -> str:
    return f"SELECT 'all' AS grid_id, x // {nj} AS i, x % {nj} AS j, (((x // {nj}) * 131 + (x % {nj}) * 17) % 1009) / 8.0::double AS v FROM (SELECT unnest(range({ni * nj})) AS x)"


def synthetic_rows(spark: SparkSession, ni: int, nj: int) -> DataFrame:
    values = F.transform(F.sequence(F.lit(0), F.lit(nj - 1)), lambda j: ((F.col("id") * 131 + j * 17) % 1009) / 8.0)
    return spark.range(ni).select(F.lit("all").alias("grid_id"), F.col("id").alias("i"), values.alias("vals"))


def embedding_cells(vectors: DataFrame) -> DataFrame:
    return vectors.select(F.lit("all").alias("grid_id"), F.col("vec_id").alias("i"), F.posexplode("embedding").alias("j", "v")).select("grid_id", "i", F.col("j").cast("long").alias("j"), F.col("v").cast("double").alias("v"))


def letter_cells(rows: DataFrame, key: str, text: str, alphabet: str, share: bool) -> DataFrame:
    """Counts of each letter of an alphabet in a text, as a share of its length if asked."""
    letters = F.array(*[F.lit(c) for c in alphabet])
    low = F.lower(text)
    x = rows.select(F.col(key).alias("i"), low.alias("low"), F.posexplode(letters).alias("j", "c"))
    n = F.char_length("low") - F.char_length(F.expr("replace(low, c, '')"))
    v = n.cast("double") / F.greatest(F.char_length("low"), F.lit(1)).cast("double") if share else n.cast("double")
    return x.select(F.lit("all").alias("grid_id"), "i", F.col("j").cast("long").alias("j"), v.alias("v"))


def letter_sql(table: str, key: str, text: str, alphabet: str, share: bool) -> str:
    v = "CAST(char_length(low) - char_length(replace(low, c, '')) AS double)" + (" / CAST(greatest(char_length(low), 1) AS double)" if share else "")
    return (f"SELECT 'all' AS grid_id, {key} AS i, j, {v} AS v FROM (SELECT {key}, lower({text}) AS low FROM {table}) t, "
            f"(SELECT x AS j, substr('{alphabet}', x::int + 1, 1) AS c FROM (SELECT unnest(range({len(alphabet)})) AS x)) a")


def axis_dictionary(df: DataFrame, col: str) -> DataFrame:
    """value -> dense index in value order."""
    return df.select(F.col(col).alias("value")).distinct().withColumn("idx", F.expr("dense_rank() over (order by value)").cast("long") - 1)


def boundary_rim(cells: DataFrame, ni: int, nj: int, mode: str) -> DataFrame:
    """A rim of one cell around a grid: "zero", "replicate" or "periodic" (for snapshot stencils); "fixed" adds none."""
    if mode == "fixed":
        return cells
    spark = cells.sparkSession
    axes = spark.range(-1, ni + 1).withColumnRenamed("id", "i").crossJoin(spark.range(-1, nj + 1).withColumnRenamed("id", "j"))
    if mode == "periodic":
        a, b = F.pmod(F.col("i"), F.lit(ni)), F.pmod(F.col("j"), F.lit(nj))
    else:
        a, b = F.greatest(F.lit(0), F.least(F.lit(ni - 1), F.col("i"))), F.greatest(F.lit(0), F.least(F.lit(nj - 1), F.col("j")))
    outer = (F.col("i") < 0) | (F.col("i") >= ni) | (F.col("j") < 0) | (F.col("j") >= nj)
    src = axes.select("i", "j", a.cast("long").alias("a"), b.cast("long").alias("b"))
    got = src.join(cells.select("grid_id", F.col("i").alias("a"), F.col("j").alias("b"), "v"), ["a", "b"])
    return got.select("grid_id", (F.col("i") + 1).alias("i"), (F.col("j") + 1).alias("j"), (F.when(outer, F.lit(0.0)).otherwise(F.col("v")) if mode == "zero" else F.col("v")).alias("v"))


BLOCKS = "grid_id string, bi int, bj int, i0 long, j0 long, ni int, nj int, data binary"


def rows_to_blocks(rows: DataFrame, height: int, width: int) -> DataFrame:
    """Rows to binary tiles of at most height x width cells (little-endian 64-bit floats, row by row)."""
    parts = rows.select("grid_id", "i", "vals", F.explode(F.sequence(F.lit(0), F.floor((F.size("vals") - 1) / width).cast("int"))).alias("bj"))
    parts = parts.select("grid_id", "i", F.floor(F.col("i") / height).cast("int").alias("bi"), "bj", F.slice("vals", F.col("bj") * width + 1, width).alias("vals"))

    def gather(table: pa.Table) -> pa.Table:
        table = table.sort_by("i")
        data = np.concatenate([np.asarray(v.values, "<f8") for v in table["vals"]])
        bi, bj = table["bi"][0].as_py(), table["bj"][0].as_py()
        row = (table["grid_id"][0].as_py(), bi, bj, bi * height, bj * width, table.num_rows, len(data) // table.num_rows, data.tobytes())
        kinds = [pa.string(), pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.binary()]
        return pa.table([pa.array([x], k) for x, k in zip(row, kinds, strict=True)], names=["grid_id", "bi", "bj", "i0", "j0", "ni", "nj", "data"])

    return parts.groupBy("grid_id", "bi", "bj").applyInArrow(gather, BLOCKS)


def blocks_to_rows(blocks: DataFrame) -> DataFrame:
    """Binary tiles to rows; each tile gives parts of rows, which meet by (grid_id, i)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r in batch.to_pylist():
                data = np.frombuffer(r["data"], "<f8")
                vals = pa.ListArray.from_arrays(pa.array(np.arange(r["ni"] + 1, dtype=np.int32) * r["nj"]), pa.array(data))
                yield pa.RecordBatch.from_arrays([pa.array([r["grid_id"]] * r["ni"]), pa.array(r["i0"] + np.arange(r["ni"])), pa.array(np.full(r["ni"], r["bj"], np.int32)), vals], ["grid_id", "i", "bj", "vals"])

    parts = blocks.mapInArrow(run, "grid_id string, i long, bj int, vals array<double>")
    each = F.transform(F.array_sort(F.collect_list(F.struct("bj", "vals"))), lambda x: x["vals"])
    return parts.groupBy("grid_id", "i").agg(F.flatten(each).alias("vals"))


def write_grid(cells: DataFrame, path: str, fmt: str = "parquet", partition_by: str | None = "grid_id") -> None:
    """Cells as files: parquet, orc, json or csv, in a folder for each grid; text: one line "i j v" a cell of one grid."""
    if fmt == "text":
        cells = cells.select(F.concat_ws(" ", "grid_id", "i", "j", "v").alias("value"))
        partition_by = None
    writer = cells.write.format(fmt)
    (writer.partitionBy(partition_by) if partition_by else writer).save(path)


def read_grid(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    if fmt == "text":
        parts = F.split("value", " ")
        return spark.read.text(path).select(parts[0].alias("grid_id"), parts[1].cast("long").alias("i"), parts[2].cast("long").alias("j"), parts[3].cast("double").alias("v"))
    return spark.read.schema(CELLS).format(fmt).load(path).select("grid_id", "i", "j", "v")


def write_grid_table(cells: DataFrame, name: str, path: str, buckets: int = 8) -> None:
    """Cells as a table bucketed by row, so that joins by (grid_id, i) need no shuffle."""
    cells.write.bucketBy(buckets, "grid_id", "i").sortBy("grid_id", "i").option("path", path).format("parquet").saveAsTable(name, mode="overwrite")


class DirtyGrid(ValueError):
    """Cells that are no grid."""


def validated(cells: DataFrame) -> DataFrame:
    """cells, if every coordinate is there, at least 0 and occurs once, and no value is null or NaN; else DirtyGrid with the counts."""
    bad = cells.groupBy("grid_id", "i", "j").agg(F.count(F.lit(1)).alias("n"), F.max(F.isnull("v") | F.isnan("v")).alias("void"))
    where = F.col("grid_id").isNull() | F.col("i").isNull() | F.col("j").isNull() | (F.col("i") < 0) | (F.col("j") < 0)
    found = bad.agg(F.count_if(F.col("n") > 1).alias("repeated"), F.count_if(where).alias("misplaced"), F.count_if("void").alias("void")).first()
    if any(found):
        raise DirtyGrid(f"{found.repeated} repeated, {found.misplaced} misplaced, {found.void} without a value")
    return cells
