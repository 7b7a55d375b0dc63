"""What the operators share: reading tables, staging in the shared folder, cutting sorted batches into groups."""

from __future__ import annotations

import atexit
import tempfile
import uuid
import zipfile
from collections.abc import Callable, Iterator
from pathlib import Path

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes of text that a Python task takes up at once; a longer text is a slice of its own.
SLICE = 4 << 20
#: ASCII white space, the only characters that separate words: [\x20\x09-\x0D]. bytes.split() cuts at exactly these.
SPACES = " \t\n\x0b\x0c\r"
_roots: dict[str, str] = {}
_sent: set[str] = set()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """A folder of this application below ``spark.checkpoint.dir``; in local mode, where one process has all tasks, a
    temporary one if that is unset. A cluster without the setting is refused: its executors share no temporary folder."""
    app = spark.sparkContext.applicationId
    if app not in _roots:
        base = spark.conf.get("spark.checkpoint.dir", None)
        if base is None:
            if not spark.sparkContext.master.split("[")[0] == "local":
                raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
            base = f"file://{tempfile.mkdtemp(prefix='narrowjoin-')}"
        root = _roots[app] = f"{base.rstrip('/')}/staged-{uuid.uuid4().hex}"
        atexit.register(_sweep, spark, root)
    return _roots[app]


#: Short rows (some tens of bytes) up to which a table is sent to every task.
SENT_ROWS = 500_000


def sent_if_few(table: DataFrame, limit: int = SENT_ROWS) -> DataFrame:
    """A written table of short rows for the smaller side of a join: sent to all tasks behind a count, else merged."""
    return F.broadcast(table) if table.limit(limit + 1).count() <= limit else table.hint("merge")


def delete(spark: SparkSession, path: str) -> None:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def _sweep(spark: SparkSession, root: str) -> None:
    try:
        delete(spark, root)
    except Exception:  # noqa: BLE001  the JVM may be gone when Python ends; the folder then stays for the operator to clear
        pass


def stage(df: DataFrame, name: str) -> DataFrame:
    """Write to the shared folder and read again: cuts lineage, and survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def sliced(batches: Iterator[pa.RecordBatch], column: int, limit: int = SLICE) -> Iterator[pa.RecordBatch]:
    """The batches in slices of at most ``limit`` bytes in a column of texts, bytes or lists, so that Python values stay few."""
    for batch in batches:
        values = batch.column(column)
        length = pc.multiply(pc.list_value_length(values), 8) if pa.types.is_list(values.type) else pc.binary_length(values)
        sizes = pc.fill_null(length, 0).to_numpy(zero_copy_only=False).astype(np.int64) + 64
        ends, at = np.cumsum(sizes), 0
        while at < batch.num_rows:
            to = max(at + 1, int(np.searchsorted(ends, (int(ends[at - 1]) if at else 0) + limit, "right")))
            yield batch.slice(at, to - at)
            at = to


def mapped(df: DataFrame, run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: str, text: int | None = 1) -> DataFrame:
    """``df.mapInArrow``, with this package sent to the executors once for each application.

    ``run`` gets slices bounded by the bytes of column ``text``; None hands on the batches as Spark makes them.
    """
    sc = df.sparkSession.sparkContext
    if sc.applicationId not in _sent:
        package = Path(__file__).resolve().parent.parent
        path = Path(tempfile.mkdtemp(prefix="narrowjoin-")) / "narrowjoin.zip"
        with zipfile.ZipFile(path, "w") as z:
            for f in sorted(package.rglob("*.py")):
                z.write(f, f.relative_to(package.parent))
        sc.addPyFile(str(path))
        _sent.add(sc.applicationId)
    if text is None:
        return df.mapInArrow(run, schema)
    return df.mapInArrow(lambda batches: run(sliced(batches, text)), schema)


def fresh(docs: DataFrame, name: str) -> str:
    """A column name that ``docs`` does not have, whatever its case."""
    taken = {c.lower() for c in docs.columns}
    while name.lower() in taken:
        name += "_"
    return name


def utf8(column: pa.Array) -> list[bytes]:
    """Texts as bytes; null counts as empty."""
    return [x or b"" for x in column.cast(pa.binary()).to_pylist()]


def grouped(batches: Iterator[pa.RecordBatch], keys: list[str]) -> Iterator[pa.Table]:
    """Cut batches that are sorted by ``keys`` into tables of whole groups; several groups come in one table.

    The rows kept back between batches are those of one group only, so memory follows the largest group.
    """
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        last = [batch.column(k)[batch.num_rows - 1] for k in keys]
        if held and [held[-1].column(k)[0] for k in keys] == last:
            held.append(batch)
            continue
        at = batch.num_rows - 1
        cols = [batch.column(k) for k in keys]
        while at and [c[at - 1] for c in cols] == last:
            at -= 1
        if at:
            yield pa.Table.from_batches([*held, batch.slice(0, at)])
            held = [batch.slice(at)]
        elif held:
            yield pa.Table.from_batches(held)
            held = [batch]
        else:
            held = [batch]
    if held:
        yield pa.Table.from_batches(held)
