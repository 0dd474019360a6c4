"""Scratch tables in the cluster's shared folder, and connected components over them."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def shared_folder(spark: SparkSession) -> str:
    """Folder that driver and executors share: the session's checkpoint folder.

    Only where the session names none and everything runs on this machine (tests) a temporary one is set.
    """
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named and not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="pathmetric-"))
    return sc.getCheckpointDir()


class Scratch:
    """Written tables that cut lineage; a lost executor re-reads them instead of recomputing."""

    def __init__(self, spark: SparkSession):
        self.spark = spark
        self.root = f"{shared_folder(spark)}/scratch-{uuid.uuid4().hex}"
        self.count = 0

    def save(self, df: DataFrame) -> DataFrame:
        self.count += 1
        path = f"{self.root}/t{self.count}"
        df.write.parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        out.scratch_path = path
        return out

    def drop(self, *tables: DataFrame) -> None:
        jvm = self.spark.sparkContext._jvm
        conf = self.spark.sparkContext._jsc.hadoopConfiguration()
        for t in tables:
            path = jvm.org.apache.hadoop.fs.Path(t.scratch_path)
            path.getFileSystem(conf).delete(path, True)


def dense_numbers(df: DataFrame, by: list[str], name: str, scratch: Scratch) -> DataFrame:
    """``df`` plus ``name``: 0, 1, 2, … in the order of ``by`` (columns that tell rows apart).

    Ranges are numbered apart and moved by the rows before them, so no task sees all rows.
    """
    ranged = scratch.save(df.repartitionByRange(*by).withColumn("__part", F.spark_partition_id()))
    sizes = ranged.groupBy("__part").agg(F.count("*").alias("__n"))  # one row a range
    before = sizes.select("__part", (F.sum("__n").over(Window.orderBy("__part")) - F.col("__n")).alias("__before"))
    at = F.row_number().over(Window.partitionBy("__part").orderBy(*by)) - 1
    return ranged.withColumn("__at", at).join(F.broadcast(before), "__part").withColumn(name, F.col("__at") + F.col("__before")).drop("__part", "__at", "__before")


#: Edge tables of at most so many rows (half a megabyte) are settled in one task instead of by rounds of joins.
LOCAL_EDGES = 32_768


def settle_locally(batches):
    """Smallest id reachable from each end of a bounded edge table: hooking and pointer jumping."""
    import numpy as np
    import pyarrow as pa

    got = [b for b in batches if b.num_rows]
    if not got:
        return
    kind = got[0].schema.field("a").type
    # Only the ids that differ are made objects and sorted.
    both = pa.concat_arrays([x.column(c) for c in "ab" for x in got]).dictionary_encode()
    ids, place = np.unique(both.dictionary.to_numpy(zero_copy_only=False), return_inverse=True)
    place = place[both.indices.to_numpy(zero_copy_only=False)]
    u, v = np.split(place, 2)
    root = np.arange(len(ids))
    while True:
        low = np.minimum(root[u], root[v])
        new = root.copy()
        np.minimum.at(new, root[u], low)
        np.minimum.at(new, root[v], low)
        new = new[new]
        if (new == root).all():
            break
        root = new
    yield pa.RecordBatch.from_arrays([pa.array(ids, kind), pa.array(ids[root], kind)], ["id", "component"])


#: Links that ``spanning`` takes at once.
LINKS_AT_ONCE = 1 << 20


def spanning(batches):
    """Of links ``u, v`` those that say the same: every end and the smallest id it reaches within a bounded slice of a task's links."""
    import pyarrow as pa

    def told(some):
        for r in settle_locally([pa.RecordBatch.from_arrays([x.column("u"), x.column("v")], ["a", "b"]) for x in some]):
            yield pa.RecordBatch.from_arrays([r.column("id"), r.column("component")], ["u", "v"])

    held, n = [], 0
    for b in batches:
        held.append(b)
        n += b.num_rows
        if n >= LINKS_AT_ONCE:
            yield from told(held)
            held, n = [], 0
    yield from told(held)


def connected_components(edges: DataFrame, scratch: Scratch, max_rounds: int = 60, local_edges: int = LOCAL_EDGES) -> DataFrame:
    """Connected components of undirected ``edges(u, v)``: one row ``(id, component)`` per linked id.

    Alternates two star contractions on distributed edge tables.  Every minimum is a
    partially aggregated ``groupBy``; it is written before it is joined back, so a hub's rows
    arrive at a plain shuffle join that adaptive execution can split.  Self-loops are ignored,
    null ends too; no edges give no rows.  ``component`` is the smallest id reachable.  An edge table of at
    most ``local_edges`` rows (counted) is settled in one task, with the same answer.
    """
    e = scratch.save(
        edges.filter("u is not null and v is not null and u <> v")
        .select(F.greatest("u", "v").alias("a"), F.least("u", "v").alias("b"))
        .distinct()
    )

    def mark(df: DataFrame):
        row = df.agg(F.count("*").alias("n"), F.bit_xor(F.xxhash64("a", "b")).alias("x")).first()
        return row["n"], row["x"]

    seen = mark(e)
    if not seen[0]:
        return e.select(F.col("a").alias("id"), F.col("b").alias("component"))
    if seen[0] <= local_edges:
        kind = dict(e.dtypes)["a"]
        return scratch.save(e.coalesce(1).mapInArrow(settle_locally, f"id {kind}, component {kind}"))
    for _ in range(max_rounds):
        both = e.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(
            e.select(F.col("b").alias("u"), F.col("a").alias("v"))
        )
        low = scratch.save(both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m")))
        wide = scratch.save(
            both.filter("v > u").join(low, "u").select(F.col("v").alias("a"), F.col("m").alias("b")).distinct()
        )
        parent = scratch.save(wide.groupBy("a").agg(F.min("b").alias("m")))
        nxt = scratch.save(
            wide.join(parent, "a")
            .filter("b <> m")
            .select(F.col("b").alias("a"), F.col("m").alias("b"))
            .unionByName(parent.select("a", F.col("m").alias("b")))
            .distinct()
        )
        scratch.drop(e, low, wide, parent)
        e, now = nxt, mark(nxt)
        if now == seen:
            roots = e.select(F.col("b").alias("id")).distinct().withColumn("component", F.col("id"))
            return e.select(F.col("a").alias("id"), F.col("b").alias("component")).unionByName(roots)
        seen = now
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")
