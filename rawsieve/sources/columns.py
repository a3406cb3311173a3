"""Raw search in columnar files: only the predicate's column chunks are searched, others fetched for row groups that hit."""

from __future__ import annotations

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession

from ..functions.compile import arrow_mask
from ..plans.cascade import PARSE
from .buffers import file_sizes, opened, scan_splits


def _own_groups(meta, start: int, n: int) -> list[int]:
    """Row groups whose middle lies in [start, start + n): each belongs to one split."""
    out = []
    for g in range(meta.num_row_groups):
        first = meta.row_group(g).column(0)
        begin = first.dictionary_page_offset or first.data_page_offset
        middle = begin + sum(meta.row_group(g).column(i).total_compressed_size for i in range(meta.num_columns)) // 2
        if start <= middle < start + n:
            out.append(g)
    return out


def scan_columns(spark: SparkSession, path: str, search: str, tree, columns: list[str], schema: str) -> DataFrame:
    """Rows whose ``search`` column passes a cascade; footers are read by the tasks, and no column chunk twice."""
    others = [c for c in columns if c != search]

    def work(splits):
        import pyarrow.parquet as pq

        for name, start, n in splits:
            with opened(name) as f:
                file = pq.ParquetFile(f)
                for g in _own_groups(file.metadata, start, n):
                    found = file.read_row_group(g, columns=[search])
                    if tree != PARSE:
                        keep = arrow_mask(tree, pc.fill_null(found.column(0).combine_chunks(), "").cast(pa.large_string()), "binary")
                        if not pc.any(keep).as_py():
                            continue
                        found = found.filter(keep)
                    if others:
                        rest = file.read_row_group(g, columns=others)
                        rest = rest if tree == PARSE else rest.filter(keep)
                        for c in others:
                            found = found.append_column(c, rest.column(c))
                    yield from found.select(columns).to_batches()

    return scan_splits(spark, path, work, schema)


def read_columns(spark: SparkSession, path: str, columns: list[str], schema: str) -> DataFrame:
    """Baseline: every row group decoded by the C++ reader."""
    return scan_columns(spark, path, columns[0], PARSE, columns, schema)


def sample_column(spark: SparkSession, path: str, column: str, n: int = 1000) -> list[bytes]:
    """Values of the first row groups of up to 16 files."""
    import pyarrow.parquet as pq

    files = [f for f, size in file_sizes(spark, path) or [] if size and not f.rsplit("/", 1)[-1].startswith("_")]
    some, out = files[::max(1, len(files) // 16)][:16], []
    for name in some:
        with opened(name) as f:
            file = pq.ParquetFile(f)
            if file.num_row_groups:
                values = file.read_row_group(0, columns=[column]).column(0).slice(0, -(-n // len(some))).to_pylist()
                out += [(v or "").encode() for v in values]
    return out[:n]
