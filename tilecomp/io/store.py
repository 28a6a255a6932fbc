"""Arrays kept as tables: in the shared folder between steps, or bucketed by block for joins without a shuffle."""

from __future__ import annotations

import atexit
import json
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

from tilecomp.storage.arrays import Coord, Tiled, tile_columns


def shared_dir(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``; a temporary one only in local runs without it."""
    sc = spark.sparkContext
    held = sc._jsc.sc().getCheckpointDir()
    if not held.isDefined():
        where = sc.getConf().get("spark.checkpoint.dir", "")
        if not where and not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        sc.setCheckpointDir(where or f"file://{tempfile.mkdtemp(prefix='tilecomp-')}")
        held = sc._jsc.sc().getCheckpointDir()
    return held.get()


def _remove(spark: SparkSession, path: str) -> None:
    sc = spark.sparkContext
    if sc._jsc is None or sc._jsc.sc().isStopped():
        return
    p = sc._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(sc._jsc.hadoopConfiguration()).delete(p, True)


#: A reader decodes as many rows at once as a row group has, so groups of blocks are kept small.
BLOCK_GROUPS = {"parquet.block.size": 8 << 20, "parquet.block.size.row.check.min": 4, "parquet.page.size.row.check.min": 4, "parquet.enable.dictionary": "false"}


def written_table(df: DataFrame, name: str, **options) -> DataFrame:
    """``df`` as a table in the shared folder, gone when this process ends."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    atexit.register(_remove, spark, path)
    df.write.options(**options).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def written_array(t: Tiled, name: str) -> Tiled:
    return t.with_df(written_table(t.df, name, **BLOCK_GROUPS), stored=True)


def save_array(t: Tiled | Coord, table: str, buckets: int = 8) -> None:
    """A bucketed table of blocks; the layout is kept in the table's properties."""
    keys = tile_columns(t.rank) if isinstance(t, Tiled) else [f"i{k}" for k in range(t.rank)]
    meta = {"kind": type(t).__name__, "dims": list(t.dims), "side": getattr(t, "side", 0), "complete": t.complete}
    t.df.write.mode("overwrite").format("parquet").bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(table)
    t.df.sparkSession.sql(f"alter table {table} set tblproperties ('tilecomp' = '{json.dumps(meta)}')")


def load_array(spark: SparkSession, table: str) -> Tiled | Coord:
    meta = json.loads(spark.sql(f"show tblproperties {table} ('tilecomp')").first()["value"])
    df = spark.table(table)
    if meta["kind"] == "Coord":
        return Coord(df, tuple(meta["dims"]), meta["complete"])
    return Tiled(df, tuple(meta["dims"]), meta["side"], meta["complete"])


def write_triples(c: Coord, path: str) -> None:
    """Lines 'i j value' after a header line with the dimensions, as text."""
    from pyspark.sql import functions as F

    cols = [f"i{k}" for k in range(c.rank)]
    head = c.df.sparkSession.createDataFrame([("% " + " ".join(map(str, c.dims)),)], "value string")
    head.unionByName(c.lift().select(F.concat_ws(" ", *cols, "v").alias("value"))).write.mode("overwrite").text(path)


def read_triples(spark: SparkSession, path: str) -> Coord:
    from pyspark.sql import functions as F

    lines = spark.read.text(path)
    dims = tuple(map(int, lines.where("value like '% %' and value like '\\%%'").first()[0][2:].split()))
    parts = F.split("value", " ")
    cells = lines.where("value not like '\\%%'")
    return Coord(cells.select(*(parts[k].cast("long").alias(f"i{k}") for k in range(len(dims))), parts[len(dims)].cast("double").alias("v")), dims)
