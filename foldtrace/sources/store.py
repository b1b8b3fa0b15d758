"""Folded traces at rest: Parquet folders for tables, rules, owners and timing, and a data source named foldtrace."""

from __future__ import annotations

import json
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, InputPartition, WriterCommitMessage

from ..functions import sequitur as sq
from ..operators import merge
from ..plans.fold import Folded

PARTS = ("cst", "unique", "owners", "timing")


def write(folded: Folded, path: str, timing: DataFrame | None = None, mode: str = "errorifexists") -> None:
    """cst, unique (each different grammar once), owners (processes of each) and, if given, timing buffers."""
    unique = folded.unique()
    folded.cst.write.mode(mode).parquet(f"{path}/cst")
    unique.write.mode(mode).parquet(f"{path}/unique")
    merge.owners(folded.grammars, unique).write.mode(mode).parquet(f"{path}/owners")
    if timing is not None:
        timing.write.mode(mode).partitionBy("codec").parquet(f"{path}/timing")


def load(spark: SparkSession, path: str, part: str) -> DataFrame:
    if part not in PARTS:
        raise ValueError(f"unknown part {part!r}")
    return spark.read.parquet(f"{path}/{part}")


def read(spark: SparkSession, path: str) -> Folded:
    """The folded trace: its grammars by process again."""
    unique, owners = load(spark, path, "unique"), load(spark, path, "owners")
    each = owners.select("gid", F.explode("ranks").alias("rank")).join(unique, "gid")
    return Folded(load(spark, path, "cst"), each.select("rank", "grammar", F.col("n_calls"), F.lit(0).cast("long").alias("peak")))


def decoded(spark: SparkSession, path: str, ranks: list[int] | None = None) -> DataFrame:
    """rank, seq, sig of all processes, or of those given: only their grammars are read."""
    symbols = merge.decode(load(spark, path, "unique"), load(spark, path, "owners"), ranks)
    return symbols.join(load(spark, path, "cst").select("term", "sig"), "term").select("rank", "seq", "sig")


class _Rows(InputPartition):
    def __init__(self, file: str):
        super().__init__(file)
        self.file = file


class _Reader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self):
        import pyarrow.fs as fs

        where, at = fs.FileSystem.from_uri(self.path) if "://" in self.path else (fs.LocalFileSystem(), self.path)
        found = where.get_file_info(fs.FileSelector(at, recursive=False))
        return [_Rows(x.path) for x in sorted(found, key=lambda x: x.path) if x.base_name.endswith(".ftg")]

    def read(self, partition: _Rows) -> Iterator[tuple]:
        import pyarrow.fs as fs

        where = fs.FileSystem.from_uri(self.path)[0] if "://" in self.path else fs.LocalFileSystem()
        with where.open_input_stream(partition.file) as f:
            for line in f.read().decode().splitlines():
                row = json.loads(line)
                for k, t in enumerate(sq.expand(sq.unpack(bytes.fromhex(row["grammar"])))):
                    yield row["rank"], k, t


class _Message(WriterCommitMessage):
    def __init__(self, file: str, rows: int):
        self.file, self.rows = file, rows


class _Writer(DataSourceWriter):
    """Folds what it is given: rows rank, seq, term, each process whole and in order inside one partition."""

    def __init__(self, path: str):
        self.path = path

    def write(self, rows) -> _Message:
        import pyarrow.fs as fs
        from pyspark import TaskContext

        where, at = fs.FileSystem.from_uri(self.path) if "://" in self.path else (fs.LocalFileSystem(), self.path)
        where.create_dir(at, recursive=True)
        file = f"{at}/part-{TaskContext.get().partitionId():05d}.ftg"
        now, folder, n, lines = None, None, 0, []

        def close():
            if folder is not None:
                lines.append(json.dumps({"rank": now, "grammar": sq.pack(folder.rules()).hex()}))

        for row in rows:
            if row["rank"] != now or folder is None:
                close()
                now, folder = row["rank"], sq.Folder()
            folder.feed(row["term"])
            n += 1
        close()
        with where.open_output_stream(file) as f:
            f.write("\n".join(lines).encode())
        return _Message(file, n)

    def commit(self, messages) -> None:
        pass

    def abort(self, messages) -> None:
        import pyarrow.fs as fs

        where = fs.FileSystem.from_uri(self.path)[0] if "://" in self.path else fs.LocalFileSystem()
        for m in messages:
            if m is not None:
                where.delete_file(m.file)


class FoldtraceSource(DataSource):
    """format("foldtrace"): writes terminal strings folded, reads them expanded. For shared storage that PyArrow reaches."""

    @classmethod
    def name(cls) -> str:
        return "foldtrace"

    def schema(self) -> str:
        return "rank bigint, seq bigint, term bigint"

    def reader(self, schema) -> _Reader:
        return _Reader(self.options["path"])

    def writer(self, schema, overwrite) -> _Writer:
        return _Writer(self.options["path"])


def register(spark: SparkSession) -> None:
    spark.dataSource.register(FoldtraceSource)


