"""Shared column builders and the scratch-table helpers of the training-data operators.

Words are maximal runs of characters outside space and U+0009..U+000D; lower-casing touches A-Z only.

Names: columns that an operator works with are chosen so that they differ from the caller's (``fresh``); a column that it adds
takes the first free one of name, name_2, name_3 and so on, so that what the caller brought is always carried along.
"""

from __future__ import annotations

import pickle
import tempfile
import uuid
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: The white space that separates words.
SPACE = " \t\n\x0b\x0c\r"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def whole_text(col: str | Column = "text") -> Column:
    """The text, with null as empty."""
    return F.coalesce(F.col(col) if isinstance(col, str) else col, F.lit(""))


def ascii_lower(text: Column) -> Column:
    """Lower-case A-Z only. A text of single-byte characters takes the engine's own faster lower()."""
    return F.when(F.octet_length(text) == F.length(text), F.lower(text)).otherwise(F.translate(text, UPPER, LOWER))


def words(text: Column) -> Column:
    """Array of the words of a text; an empty array for a text without words."""
    bare = F.btrim(text, F.lit(SPACE))
    return F.when(bare == "", F.array().cast("array<string>")).otherwise(F.split(bare, "[ \\t-\\r]+"))


def fresh(taken: Iterable[str], *names: str) -> list[str]:
    """The first free one of name, name_2, name_3, ... for each name; upper and lower case count as equal, as in Spark."""
    used, out = {c.lower() for c in taken}, []
    for name in names:
        k, free = 1, name
        while free.lower() in used:
            k += 1
            free = f"{name}_{k}"
        used.add(free.lower())
        out.append(free)
    return out


def quoted(name: str) -> str:
    return "`" + name.replace("`", "``") + "`"


def columns_of(df: DataFrame) -> list[Column]:
    """All columns by their names, whatever characters those hold."""
    return [F.col(quoted(c)) for c in df.columns]


def scratch_root(spark: SparkSession) -> str:
    """The shared folder of ``spark.checkpoint.dir``; a local temporary one only in local mode."""
    found = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
        raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
    return f"file://{tempfile.gettempdir()}/geobulk-{spark.sparkContext.applicationId}"


def scratch_path(spark: SparkSession, label: str) -> str:
    return f"{scratch_root(spark)}/geobulk/{label}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, label: str, session: SparkSession | None = None) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: lineage is cut and a lost executor loses nothing."""
    path = scratch_path(df.sparkSession, label)
    df.write.parquet(path)
    back = (session or df.sparkSession).read.schema(df.schema).parquet(path)
    back.scratch = path
    return back


def together(*tables: DataFrame) -> DataFrame:
    """The rows of scratch tables with the same columns, in one scan: each scan of a plan costs the driver a broadcast of its settings."""
    return tables[0].sparkSession.read.schema(tables[0].schema).parquet(*[df.scratch for df in tables])


def _folder(df: DataFrame):
    """(file system, path) of a scratch table."""
    context = df.sparkSession.sparkContext
    path = context._jvm.org.apache.hadoop.fs.Path(df.scratch)
    return path.getFileSystem(context._jsc.hadoopConfiguration()), path


def scratch_bytes(df: DataFrame) -> int:
    """The size of a scratch table's files, without a job."""
    files, path = _folder(df)
    return files.getContentSummary(path).getLength()


def discard(*tables: DataFrame) -> None:
    """Delete scratch tables that nothing reads any more."""
    for df in tables:
        files, path = _folder(df)
        files.delete(path, True)


def with_locator(docs: DataFrame) -> tuple[DataFrame, str, str]:
    """(``docs`` with the place of each row's content, the names of its file and row columns).

    Rows that come from no file, or bring a column _metadata of their own, are written to one first.
    """
    file, row = fresh(docs.columns, "__file", "__row")
    place = [F.col("_metadata.file_path").alias(file), F.col("_metadata.row_index").alias(row)]
    hidden = docs._jdf.queryExecution().analyzed().metadataOutput().mkString(" ")
    if "_metadata" in hidden and "_metadata" not in [c.lower() for c in docs.columns]:
        return docs.select(*columns_of(docs), *place), file, row
    bare = materialise(docs.toDF(*[f"c{i}" for i in range(len(docs.columns))]), "located")
    return bare.select(*[F.col(f"c{i}").alias(c) for i, c in enumerate(docs.columns)], *place), file, row


#: Matches whose lengths are summed one by one; the sums of such blocks are summed once more.
SUM_BLOCK = 64


def with_places(df: DataFrame, *cuts: str) -> DataFrame:
    """``df`` with the starts of all matches as array <cut>_at, for struct columns <cut>(p, m) of a text's pieces and matches.

    A fold that gathers its result would copy it at every step; sums of blocks keep the cost in proportion to the matches. Every
    level is a column of its own and is used twice, so that the optimizer doesn't put one level's work inside the next.
    """
    none = "CAST(array() AS array<int>)"
    lengths = {f"{c}_l": F.expr(f"CASE WHEN {c} IS NULL OR size({c}.m) = 0 THEN {none} ELSE transform({c}.m, (m, i) -> length({c}.p[i]) + length(m)) END") for c in cuts}
    sums = {
        f"{c}_s": F.expr(f"CASE WHEN size({c}_l) = 0 THEN {none} ELSE transform(sequence(0, CAST((size({c}_l) - 1) div {SUM_BLOCK} AS INT)), b -> aggregate(slice({c}_l, b * {SUM_BLOCK} + 1, {SUM_BLOCK}), 0, (a, x) -> a + x)) END")
        for c in cuts
    }
    before = {f"{c}_b": F.expr(f"transform({c}_s, (x, b) -> aggregate(slice({c}_s, 1, b), 0, (a, y) -> a + y))") for c in cuts}
    block = f"CAST(i div {SUM_BLOCK} AS INT)"
    at = {
        f"{c}_at": F.expr(f"CASE WHEN size({c}_b) = 0 THEN {none} ELSE transform({c}_l, (x, i) -> {c}_b[{block}] + aggregate(slice({c}_l, {block} * {SUM_BLOCK} + 1, i % {SUM_BLOCK}), 0, (a, y) -> a + y) + length({c}.p[i])) END")
        for c in cuts
    }
    return df.withColumns(lengths).withColumns(sums).withColumns(before).withColumns(at)


#: Rows that a pickled object travels in.
CHUNKS, CHUNK = "at long, blob binary", 4 << 20


def chunks(made: object) -> Iterator[pa.RecordBatch]:
    blob = pickle.dumps(made, pickle.HIGHEST_PROTOCOL)
    for i in range(0, len(blob), CHUNK):
        yield pa.RecordBatch.from_arrays([pa.array([i]), pa.array([blob[i : i + CHUNK]], pa.binary())], ["at", "blob"])


class Packed:
    """An object of bounded size that a task has made: the driver only passes its bytes on, each Python worker unpacks them once."""

    def __init__(self, blob: bytes):
        self.blob, self.made = blob, None

    @staticmethod
    def collect(rows: DataFrame) -> Packed:
        return Packed(b"".join(bytes(r["blob"]) for r in rows.orderBy("at").toLocalIterator()))

    def get(self):
        if self.made is None:
            self.made, self.blob = pickle.loads(self.blob), b""
        return self.made


def slices(batches: Iterator[pa.RecordBatch], rows: int = 256) -> Iterator[pa.RecordBatch]:
    """Few rows at once, so that the Python objects made of them stay small."""
    for batch in batches:
        for i in range(0, batch.num_rows, rows):
            yield batch.slice(i, rows)


def one_batch(held: list[pa.RecordBatch]) -> pa.RecordBatch:
    """The rows of ``held`` as one batch; the list is emptied."""
    made = pa.Table.from_batches(held).combine_chunks().to_batches()[0]
    held.clear()
    return made


def gathered(batches: Iterator[pa.RecordBatch], size: int = 18 << 20, rows: int = 512) -> Iterator[pa.RecordBatch]:
    """Rows in groups of about ``size`` bytes; what a group was made of is let go before it is handed on."""
    held, total = [], 0
    for part in slices(batches, rows):
        held.append(part)
        total += part.nbytes
        del part
        if total >= size:
            yield one_batch(held)
            total = 0
            pa.default_memory_pool().release_unused()
    if held:
        yield one_batch(held)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
