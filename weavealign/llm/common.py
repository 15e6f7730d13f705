"""What the operators of this subpackage share: tables in the shared folder, columns, components."""

from __future__ import annotations

import atexit
import ctypes
import shutil
import tempfile
import uuid
import zipfile
from collections.abc import Callable, Iterator
from pathlib import Path

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: The word rule of all contracts: runs of anything but the six ASCII white-space characters.
WORD = r"[^\x20\x09-\x0D]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

BATCH, BATCH_BYTES = "spark.sql.execution.arrow.maxBytesPerBatch", 4 << 20

_own: dict[str, str] = {}
_shipped: set[str] = set()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ship(spark: SparkSession) -> None:
    """Send this package to the Python workers once a session, so that they need no shared path.

    Batches to them are also bounded in bytes (a setting of the running session, lowered only): the default allows
    64 MB of text a batch, of which each side holds several copies.
    """
    if spark.sparkContext._jvm.org.apache.spark.network.util.JavaUtils.byteStringAsBytes(spark.conf.get(BATCH)) > BATCH_BYTES:
        spark.conf.set(BATCH, str(BATCH_BYTES))
    app = spark.sparkContext.applicationId
    if app in _shipped:
        return
    root = Path(__file__).resolve().parents[1]
    folder = tempfile.mkdtemp(prefix="weavealign-code-")
    atexit.register(shutil.rmtree, folder, True)
    with zipfile.ZipFile(f"{folder}/weavealign_code.zip", "w", zipfile.ZIP_DEFLATED) as z:
        for p in sorted(root.rglob("*.py")):
            z.write(p, p.relative_to(root.parent))
    spark.sparkContext.addPyFile(f"{folder}/weavealign_code.zip")
    _shipped.add(app)


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir; in local mode an own one where that is unset."""
    if given := spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir():
        return given
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
    app = spark.sparkContext.applicationId
    if app not in _own:
        _own[app] = tempfile.mkdtemp(prefix="weavealign-")
        atexit.register(shutil.rmtree, _own[app], True)
    return f"file://{_own[app]}"


def release() -> None:
    """Give back to the system what the allocators of this process hold free."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # not glibc
        pass


def lean(run: Callable[[Iterator], Iterator]) -> Callable[[Iterator], Iterator]:
    """run over a partition in a Python worker, which lives on for the next task: at the end free memory is given back."""

    def leaner(batches: Iterator) -> Iterator:
        try:
            yield from run(batches)
        finally:
            release()

    return leaner


class Workspace:
    """Tables that cut a lineage: Parquet in the shared folder, so that a lost executor costs no recomputation.

    drop() removes what is no longer read; what a returned DataFrame still reads stays until the program ends.
    """

    def __init__(self, spark: SparkSession, name: str):
        self.spark, self.path = spark, f"{shared_dir(spark)}/weavealign/{name}-{uuid.uuid4().hex[:12]}"
        atexit.register(self.drop)

    def keep(self, df: DataFrame, name: str) -> DataFrame:
        df.write.parquet(f"{self.path}/{name}")
        return self.spark.read.schema(df.schema).parquet(f"{self.path}/{name}")

    def drop(self, *names: str) -> None:
        try:
            jvm = self.spark.sparkContext._jvm
            for at in [f"{self.path}/{n}" for n in names] or [self.path]:
                p = jvm.org.apache.hadoop.fs.Path(at)
                p.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)
        except Exception:  # noqa: BLE001  the session may have ended before the program
            if names:
                raise


def lower_ascii(c: Column) -> Column:
    return F.translate(c, UPPER, LOWER)


def crc_mod(doc_id: Column, m: int) -> Column:
    """crc32 of the id as text, modulo m; null stays null."""
    return F.crc32(doc_id.cast("string").cast("binary")) % m


def drawn(rows: DataFrame, h: str, n: int) -> DataFrame:
    """The n rows of smallest hash h (a long column), all where there are no more, in that order; ties by the other columns.

    The bound on the hash comes from the count of rows, so that only about n of them are sorted and sent on.
    """
    order = [h, *(c for c in rows.columns if c != h)]
    total = rows.count()
    share = (n + 8 * n**0.5 + 16) / max(1, total)
    while share < 1:
        near = rows.where(F.col(h) < int(share * 2**64) - 2**63)
        if near.count() >= n:
            return near.orderBy(*order).limit(n)
        share *= 2
    return rows.orderBy(*order).limit(n)


def components(ws: Workspace, edges: DataFrame, name: str) -> DataFrame:
    """(node, comp) of the undirected edges (u, v): comp is the smallest node reachable.

    Min-label hooking with pointer jumping: each round halves paths, so rounds grow with the logarithm of the
    longest chain. Every round is a written table; a round pre-aggregates on the map side, so a hub is no hot task.
    """
    both = ws.keep(edges.select("u", "v").union(edges.select(F.col("v"), F.col("u"))).where("u <> v").distinct(), f"{name}-edges")
    label = ws.keep(both.groupBy(F.col("u").alias("node")).agg(F.min("v").alias("m")).select("node", F.least("node", "m").alias("comp")), f"{name}-0")
    k = 0
    while True:
        k += 1
        near = both.join(label.select(F.col("node").alias("v"), "comp"), "v").groupBy(F.col("u").alias("node")).agg(F.min("comp").alias("near"))
        hooked = label.join(near, "node", "left").select("node", F.col("comp").alias("was"), F.least("comp", "near").alias("c"))
        # a root that saw a smaller label passes it to its whole tree
        via = hooked.groupBy(F.col("was").alias("root")).agg(F.min("c").alias("best"))
        step = hooked.join(via, hooked["was"] == via["root"]).select("node", "was", F.least("c", "best").alias("c"))
        jump = step.select(F.col("node").alias("at"), F.col("c").alias("up"))
        new = ws.keep(step.join(jump, step["c"] == jump["at"], "left").select("node", "was", F.least("c", "up").alias("comp")), f"{name}-{k}")
        ws.drop(f"{name}-{k - 1}")
        if not new.where("comp <> was").limit(1).count():
            return new.select("node", "comp")
        label = new.select("node", "comp")
