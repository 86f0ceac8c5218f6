"""Tables in the shared folder, sending of this package, counters."""

from __future__ import annotations

import os
import tempfile
import uuid
import zipfile
from dataclasses import dataclass, field
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

_shipped: set[str] = set()
_tables: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session; a local folder only where it is unset and one machine runs all."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not found:
        master = spark.sparkContext.master
        if master != "local" and not master.startswith("local["):
            raise ValueError(f"spark.checkpoint.dir must name a shared folder on {master}")
        found = os.path.join(tempfile.gettempdir(), "paretojoin-shared")
    return found.rstrip("/")


def scratch(spark: SparkSession, kind: str) -> str:
    return f"{shared_dir(spark)}/{kind}-{uuid.uuid4().hex}"


def kept_folder(spark: SparkSession, kind: str) -> str:
    """A new folder that drop_since and clear delete as they do tables."""
    path = scratch(spark, kind)
    _tables.append(path)
    return path


def files(spark: SparkSession) -> int:
    """Files of an intermediate table, at most: a few for each core, or an eighth of the shuffle partitions."""
    return max(4 * spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")) // 8)


def cut(df: DataFrame, kind: str = "cut", wide: bool = True) -> DataFrame:
    """df as a table in the shared folder: lineage ends there, and a lost executor costs one read.

    Many small partitions share a file: most of these tables are small, and each file costs its own commit, and on
    a local file system processes that set its rights. wide=False is for heavy work on each row of a scan: its tasks stay as they are.
    """
    spark = df.sparkSession
    path = scratch(spark, kind)
    (df.coalesce(files(spark)) if wide else df).write.parquet(path)
    _tables.append(path)
    return spark.read.schema(df.schema).parquet(path)


def made() -> int:
    """A mark for drop_since: how many tables there are."""
    return len(_tables)


def drop_since(spark: SparkSession, mark: int, *kept: DataFrame) -> int:
    """Deletes the tables made after the mark but those that the kept frames read, by Hadoop's own file system."""
    from urllib.parse import urlparse

    read = [urlparse(f).path for df in kept for f in df.inputFiles()]
    conf = spark._jsparkSession.sessionState().newHadoopConf()
    gone = [t for t in _tables[mark:] if not any(f.startswith(urlparse(t).path + "/") for f in read)]
    for t in gone:
        where = spark._jvm.org.apache.hadoop.fs.Path(t)
        where.getFileSystem(conf).delete(where, True)
        _tables.remove(t)
    return len(gone)


def clear(spark: SparkSession) -> int:
    """Deletes the tables that `cut` has made in this process; call it when results are written."""
    return drop_since(spark, 0)


def ship_package(spark: SparkSession) -> None:
    """Sends this package to the executors' Python workers, once for each application."""
    app = spark.sparkContext.applicationId
    if app not in _shipped:
        root = Path(__file__).resolve().parents[1]
        out = os.path.join(tempfile.mkdtemp(prefix="pj-"), f"{root.name}.zip")
        with zipfile.ZipFile(out, "w") as z:
            for p in sorted(root.rglob("*.py")):
                z.write(p, p.relative_to(root.parent))
        spark.sparkContext.addPyFile(out)
        _shipped.add(app)


def moved(spark: SparkSession, since: int = -1) -> tuple[int, int, int]:
    """(last stage, bytes shuffled, bytes spilled to disk) of the stages after `since`, from the application's own status store."""
    gate = spark.sparkContext._gateway
    store = spark.sparkContext._jsc.sc().statusStore()
    stages = store.stageList(None, False, False, gate.new_array(gate.jvm.double, 0), gate.jvm.java.util.ArrayList())
    last, shuffled, spilled = since, 0, 0
    for i in range(stages.size()):
        s = stages.apply(i)
        if s.stageId() > since:
            last = max(last, s.stageId())
            shuffled, spilled = shuffled + s.shuffleWriteBytes(), spilled + s.diskBytesSpilled()
    return last, shuffled, spilled


@dataclass
class Metrics:
    """What a run cost. point_checks counts comparisons made in Python kernels; a rerun task counts again."""

    method: str = ""
    rows_scanned: int = 0
    point_checks: int = 0
    region_checks: int = 0
    join_rows: int = 0
    trie_nodes: int = 0
    trie_bytes: int = 0
    result_rows: int = 0
    shuffle_bytes: int = 0
    spill_bytes: int = 0
    prepare_s: float = 0.0
    run_s: float = 0.0
    rounds: list[dict] = field(default_factory=list)

    def row(self) -> dict:
        return {k: v for k, v in self.__dict__.items() if k != "rounds"} | {"n_rounds": len(self.rounds)}
