"""Connected components of an edge table: stars within tasks, then repeated minimum labels with pointer jumping."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Edges that a task makes stars of at a time.
EACH = 1 << 20
#: A key with more than one row in so many is hot: there are fewer than that many of them, whatever the input.
HOT = 500


def checkpoint_folder(spark: SparkSession) -> str:
    """The session's shared folder for checkpoints. A temporary one is made only for a local master, where one machine is all."""
    context = spark.sparkContext
    if not context.getCheckpointDir():
        given = spark.conf.get("spark.checkpoint.dir", None)
        if not given and not context.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        context.setCheckpointDir(given or tempfile.mkdtemp(prefix="trigraph-"))
    return context.getCheckpointDir()


#: Makes Spark delete an action's shuffle files at its end; else they stay until the driver happens to collect its garbage.
SWEEP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def swept(df: DataFrame, action: Callable[[DataFrame], object]):
    """action(df), after which nothing remains of the shuffles that it made. The setting is read where a frame is made."""
    conf = df.sparkSession.conf
    before = conf.get(SWEEP)
    conf.set(SWEEP, "true")
    try:
        return action(df.select("*"))
    finally:
        conf.set(SWEEP, before)


def checkpointed(df: DataFrame) -> DataFrame:
    """Cuts the lineage with a reliable checkpoint in checkpoint_folder(); the shuffles behind it leave the disk."""
    checkpoint_folder(df.sparkSession)
    return swept(df, lambda x: x.checkpoint())


def stored(df: DataFrame) -> DataFrame:
    """As checkpointed(), as Parquet: a fraction of a checkpoint's bytes for long tables of numbers. What is stored already stays."""
    if getattr(df, "_trigraph_stored", False):
        return df
    path = f"{checkpoint_folder(df.sparkSession)}/stored-{uuid.uuid4()}"
    swept(df, lambda x: x.write.parquet(path))
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._trigraph_stored = True
    return out


def hot_keys(rows: DataFrame, key: str, least: int = 256) -> list:
    """The values of the key that more than `least` rows, and more than one in HOT of all, carry: fewer than HOT values."""
    most = max(least, rows.count() // HOT)
    counts = rows.where(F.col(key).isNotNull()).groupBy(key).agg(F.count("*").alias("n")).where(F.col("n") > most)
    return [r[0] for r in counts.select(key).collect()]


def look_up(rows: DataFrame, key: str, table: DataFrame, at: str, hot: list, how: str = "inner") -> DataFrame:
    """rows joined to table, which has one row for each value of `at`, where rows' key may be hot.

    The table's rows of the hot values (see hot_keys()) are broadcast, fewer than HOT; the others are joined as usual, so that
    no task gets the rows of a hot key together."""
    if not hot:
        return rows.join(table, F.col(key) == F.col(at), how)
    often, rest = F.col(key).isin(hot), F.coalesce(~F.col(key).isin(hot), F.lit(True))
    few = F.broadcast(table.where(F.col(at).isin(hot)))
    return rows.where(often).join(few, F.col(key) == F.col(at), how).unionByName(rows.where(rest).join(table.where(~F.col(at).isin(hot)), F.col(key) == F.col(at), how))


def _stars(u: pa.Array, v: pa.Array) -> tuple[pa.Array, pa.Array]:
    """The nodes of some edges, sorted, and the smallest node of each one's component within them."""
    nodes = pc.unique(pa.concat_arrays([u, v]))
    nodes = nodes.take(pc.sort_indices(nodes))
    x, y = (pc.index_in(e, value_set=nodes).to_numpy() for e in (u, v))
    label = np.arange(len(nodes))
    while True:
        p, q = label[x], label[y]
        open_ones = p != q
        if not open_ones.any():
            return nodes, nodes.take(pa.array(label))
        np.minimum.at(label, np.maximum(p, q)[open_ones], np.minimum(p, q)[open_ones])
        while (label[label] != label).any():
            label = label[label]


def contracted(edges: DataFrame) -> DataFrame:
    """node, component: the edges (a, b) of each task, EACH at a time, made stars around the smallest node of what they connect."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, rows = [], 0

        def answer() -> pa.RecordBatch:
            whole = pa.Table.from_batches(held)
            return pa.RecordBatch.from_arrays([*_stars(*(whole[c].combine_chunks() for c in ("a", "b")))], names=["node", "component"])

        for batch in batches:
            held.append(batch)
            rows += batch.num_rows
            if rows >= EACH:
                yield answer()
                held, rows = [], 0
        if rows:
            yield answer()

    kind = edges.schema["a"].dataType.simpleString()
    return edges.mapInArrow(run, f"node {kind}, component {kind}")


def connected_components(edges: DataFrame, left: str = "u", right: str = "v") -> DataFrame:
    """node, component (its smallest node) for every node with an edge to another one.

    Tasks first make stars of the edges that they hold, up to EACH at a time; where that is all edges, this is the answer.
    Then, each round, a node takes the smallest label among itself and its neighbours, then the label of its label; labels
    of a star settle in one round, of a path in a logarithmic number. Hubs are harmless: minima combine before the shuffle,
    and labels that many rows ask for are broadcast (look_up()). Null ends and loops are ignored."""
    given = checkpointed(edges.select(F.col(left).alias("a"), F.col(right).alias("b")).where("a <> b"))
    tasks = max(1, -(-given.count() // EACH))
    stars = checkpointed(contracted(given.coalesce(tasks)))
    if tasks == 1:
        return stars
    arms = stars.where("node <> component").select(F.col("node").alias("a"), F.col("component").alias("b"))
    both = checkpointed(arms.union(arms.select("b", "a")).distinct())
    hubs = hot_keys(both, "b")
    labels = checkpointed(both.groupBy("a").agg(F.min("b").alias("least")).select(F.col("a").alias("node"), F.least("a", "least").alias("component")))
    while True:
        heard = look_up(both, "b", labels, "node", hubs).groupBy("a").agg(F.min("component").alias("heard"))
        nearer = checkpointed(labels.join(heard, labels["node"] == heard["a"]).select("node", F.col("component").alias("was"), F.least("component", "heard").alias("now")))
        jump = nearer.select(F.col("node").alias("at"), F.col("now").alias("further"))
        new = checkpointed(look_up(nearer, "now", jump, "at", hot_keys(nearer, "now"), "left").select("node", "was", F.least("now", F.coalesce("further", "now")).alias("component")))
        labels = new.select("node", "component")
        if new.where("was <> component").isEmpty():
            return labels
