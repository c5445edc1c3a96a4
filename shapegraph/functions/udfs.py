"""The user-function surface: Arrow functions, a table function and a data source, each with a built-in twin."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


@F.pandas_udf(T.StringType())
def term_kind_arrow(terms: pd.Series) -> pd.Series:
    return terms.where(~terms.str.startswith('"'), "lit").str.split(":", n=1).str[0]


@F.pandas_udf(T.DoubleType())
def edge_entropy(counts: pd.Series) -> float:
    """Shannon entropy (bits) of the counts of a group."""
    p = counts.to_numpy(dtype=float)
    p = p[p > 0] / p[p > 0].sum()
    return float(-(p * np.log2(p)).sum()) if len(p) else 0.0


@F.pandas_udf(T.ArrayType(T.StringType()))
def canonical_parts(texts: pd.Series) -> pd.Series:
    """The canonical texts of a pattern's prunable trees, all of its labels allowed: what the advisor counts."""
    from shapegraph.plans import advisor
    from shapegraph.plans.query import parse_pattern

    return texts.map(lambda t: sorted(advisor.prunable_parts([parse_pattern(t)])))


@F.udtf(returnType=T.StructType([T.StructField("atom_no", T.IntegerType()), *(T.StructField(c, T.StringType()) for c in ("p", "s", "o")), T.StructField("in_head", T.BooleanType())]))
class ParseAtoms:
    """Rows of a pattern's atoms: ``select * from parse_atoms('x <- p(x,y)')``."""

    def eval(self, text: str) -> Iterator[tuple]:
        from shapegraph.plans.query import parse_pattern

        q = parse_pattern(text)
        for i, a in enumerate(q.atoms):
            yield i, a.p, a.s, a.o, any(v in q.head for v in a.ends)


class NTriplesSource(DataSource):
    """``spark.read.format('ntriples').load(path)``: a task a file, of any store that Arrow opens by its address (file, hdfs, s3, gs)."""

    @classmethod
    def name(cls) -> str:
        return "ntriples"

    def schema(self) -> str:
        return "s string, p string, o string"

    def reader(self, schema) -> DataSourceReader:
        return _NTriplesReader(self.options["path"])


def _opened(address: str):
    """(file system, path) of an address; a path without a scheme is a local one."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(address) if ":/" in address else (fs.LocalFileSystem(), address)


class _NTriplesReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path if not path.startswith("file:/") or path.startswith("file://") else f"file://{path[5:]}"

    def partitions(self) -> list[InputPartition]:
        from pyarrow import fs

        store, path = _opened(self.path)
        found = store.get_file_info(path)
        if found.type != fs.FileType.Directory:
            return [InputPartition((self.path, path))]
        files = [x.path for x in store.get_file_info(fs.FileSelector(path)) if x.type == fs.FileType.File and not x.base_name.startswith(("_", "."))]
        return [InputPartition((self.path, f)) for f in sorted(files)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        import io
        import re

        line = re.compile(r'(<[^>]*>|".*") <([^>]*)> (<[^>]*>|".*") \.$')
        plain = lambda x: re.sub(r"\\(.)", lambda m: {"n": "\n", "r": "\r"}.get(m[1], m[1]), x[1:-1] if x[0] == "<" else x)
        address, path = partition.value
        with _opened(address)[0].open_input_stream(path) as raw:
            for text in io.TextIOWrapper(raw, encoding="utf-8", newline="\n"):
                if m := line.match(text.rstrip("\n")):
                    yield plain(m[1]), m[2], plain(m[3])


def register(spark) -> None:
    spark.udtf.register("parse_atoms", ParseAtoms)
    spark.udf.register("term_kind_arrow", term_kind_arrow)
    spark.udf.register("edge_entropy", edge_entropy)
    spark.dataSource.register(NTriplesSource)
