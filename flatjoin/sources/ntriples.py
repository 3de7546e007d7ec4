"""N-Triples text: a Spark data source (``ntriples``), and the same as DataFrame expressions.

``read_ntriples`` splits lines with built-in functions and stays in the JVM; the Python data
source serves streams of files and options such as a base prefix. Lines that are no triple are
dropped, or kept with ``keep_bad``.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

LINE = r'^\s*(<[^>]*>)\s+(<[^>]*>)\s+(<[^>]*>|"(?:[^"\\]|\\.)*"(?:@[\w-]+|\^\^<[^>]*>)?)\s*\.\s*$'
SCHEMA = "s string, p string, o string, o_kind string"


def _plain(term):
    body = F.regexp_replace(F.regexp_extract(term, r'^"((?:[^"\\]|\\.)*)"', 1), r"\\(.)", "$1")
    return F.when(term.startswith("<"), F.regexp_extract(term, "^<(.*)>$", 1)).otherwise(body)


def read_ntriples(spark: SparkSession, path: str) -> DataFrame:
    lines = spark.read.text(path)
    part = lambda k: F.regexp_extract("value", LINE, k)
    rows = lines.where(F.col("value").rlike(LINE)).select(part(1).alias("s"), part(2).alias("p"), part(3).alias("o"))
    kind = F.when(F.col("o").startswith("<"), "iri").otherwise("lit")
    return rows.select(_plain(F.col("s")).alias("s"), _plain(F.col("p")).alias("p"), _plain(F.col("o")).alias("o"), kind.alias("o_kind"))


def write_ntriples(triples: DataFrame, path: str) -> None:
    quoted = F.concat(F.lit('"'), F.regexp_replace(F.regexp_replace("o", r"\\", r"\\\\"), '"', r"\\\\" + '"'), F.lit('"'))
    o = F.when(F.col("o_kind") == "iri", F.concat(F.lit("<"), "o", F.lit(">"))).otherwise(quoted)
    line = F.concat(F.lit("<"), "s", F.lit("> <"), "p", F.lit("> "), o, F.lit(" ."))
    triples.select(line.alias("value")).write.text(path)


class _File(InputPartition):
    def __init__(self, path: str):
        self.path = path


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.path = options["path"]
        self.keep_bad = str(options.get("keep_bad", "false")).lower() == "true"

    def partitions(self):
        from pyarrow import fs

        store, root = _filesystem(self.path)
        found = store.get_file_info(fs.FileSelector(root, allow_not_found=True)) if store.get_file_info(root).type == fs.FileType.Directory else [store.get_file_info(root)]
        return [_File(f.path) for f in sorted(found, key=lambda f: f.path) if f.type == fs.FileType.File and not f.base_name.startswith((".", "_"))] or [_File("")]

    def read(self, partition) -> Iterator[tuple]:
        import io

        if not partition.path:
            return
        store, _ = _filesystem(self.path)
        with store.open_input_stream(partition.path) as f:
            for line in io.TextIOWrapper(io.BufferedReader(f), encoding="utf-8"):
                m = re.match(LINE, line)
                if m:
                    s, p, o = m.groups()
                    body = re.match(r'^"((?:[^"\\]|\\.)*)"', o)
                    yield s[1:-1], p[1:-1], re.sub(r"\\(.)", r"\1", body[1]) if body else o[1:-1], "lit" if body else "iri"
                elif self.keep_bad and line.strip():
                    yield None, None, line.rstrip("\n"), "bad"


def _filesystem(uri: str):
    from pyarrow import fs

    if uri.startswith("file:") or "://" not in uri:
        return fs.LocalFileSystem(), re.sub(r"^file:/*", "/", uri)
    return fs.FileSystem.from_uri(uri)


class NTriplesSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "ntriples"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return _Reader(dict(self.options))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(NTriplesSource)
