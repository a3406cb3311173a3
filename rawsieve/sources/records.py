"""JSON lines as a data source with column pruning and filter pushdown, and a sink of the same form."""

from __future__ import annotations

import json
import os
import uuid

import pyarrow as pa
from pyspark.sql.datasource import DataSource, DataSourceArrowWriter, DataSourceReader, InputPartition, WriterCommitMessage

from ..functions.compile import arrow_mask
from ..functions.rawfilters import Options
from ..plans.planner import plan_cascade
from ..plans.sqlwhere import from_source_filters, parse_where
from ..session import local_path


class Span(InputPartition):
    def __init__(self, path: str, start: int, length: int):
        self.path, self.start, self.length = path, start, length


def spans(path: str, size: int) -> list[Span]:
    base = local_path(path)
    names = [base] if os.path.isfile(base) else [os.path.join(base, n) for n in sorted(os.listdir(base)) if not n.startswith((".", "_"))]
    return [Span(n, at, min(size, os.path.getsize(n) - at)) for n in names for at in range(0, os.path.getsize(n), size)]


class RecordSource(DataSource):
    """Options: path; where (text of a predicate, which may hold OR); split_bytes. Pushed filters are joined to it."""

    @classmethod
    def name(cls):
        return "rawsieve"

    def schema(self):
        return self.options.get("schema", "raw string")

    def reader(self, schema):
        return RecordReader(self.options, schema)

    def writer(self, schema, overwrite):
        return RecordWriter(self.options)


class RecordReader(DataSourceReader):
    def __init__(self, options, schema):
        self.path, self.schema = options["path"], schema
        self.pred = parse_where(options["where"]) if options.get("where") else None
        self.size = int(options.get("split_bytes", 32 << 20))

    def pushFilters(self, filters):
        pred, rest = from_source_filters(filters)
        if pred is not None:
            self.pred = pred if self.pred is None else self.pred & pred
        return rest  # Spark applies all of them again: a raw filter may pass too much

    def partitions(self):
        return spans(self.path, self.size)

    def read(self, partition):
        """Calibrates on this split; only survivors are decoded and leave Python, as Arrow batches."""
        with open(partition.path, "rb") as f:
            start = partition.start
            if start:
                f.seek(start - 1)
                f.readline()
                start = f.tell()
            end = partition.start + partition.length
            data = f.read(max(0, end - start))
            if data and not data.endswith(b"\n"):
                data += f.readline()
        lines = data.split(b"\n")[:-1] if data.endswith(b"\n") else data.split(b"\n")
        lines = [x for x in lines if x]
        if not lines:
            return
        if self.pred is not None:
            step = max(1, len(lines) // 1000)
            tree = plan_cascade(lines[::step][:1000], self.pred, "json", Options(), form="batch").cascade
            keep = arrow_mask(tree, pa.array([x.decode(errors="replace") for x in lines], pa.large_string()))
            lines = [x for x, k in zip(lines, keep.to_pylist(), strict=True) if k]
        names, kinds = self.schema.names, {f.name: f.dataType.typeName() for f in self.schema.fields}
        from pyspark.sql.pandas.types import to_arrow_schema

        arrow = to_arrow_schema(self.schema)
        for at in range(0, len(lines), 4096):
            rows = []
            for x in lines[at:at + 4096]:
                try:
                    r = json.loads(x.decode(errors="replace"))
                except ValueError:
                    continue
                rows.append({n: _fit(r.get(n), kinds[n]) for n in names})
            if rows:
                yield pa.RecordBatch.from_pylist(rows, arrow)


def _fit(v, kind):
    """Values that Spark's parser would not read into the field's type are null."""
    if v is None or kind == "struct":
        return v if v is None or isinstance(v, dict) else None
    if kind in ("long", "integer"):
        return v if isinstance(v, int) and not isinstance(v, bool) else None
    if kind == "double":
        return float(v) if isinstance(v, int | float) and not isinstance(v, bool) else None
    if kind == "boolean":
        return v if isinstance(v, bool) else None
    return v if isinstance(v, str) else json.dumps(v)


class Written(WriterCommitMessage):
    def __init__(self, temporary: str, final: str, rows: int):
        self.temporary, self.final, self.rows = temporary, final, rows


class RecordWriter(DataSourceArrowWriter):
    """Writes beside the target and renames at commit, so that failed attempts leave nothing."""

    def __init__(self, options):
        self.path = local_path(options["path"])

    def write(self, iterator):
        os.makedirs(self.path, exist_ok=True)
        name, n = f"part-{uuid.uuid4().hex}.jsonl", 0
        own = f"{self.path}/.{name}"
        with open(own, "w") as f:
            for batch in iterator:
                for r in batch.to_pylist():
                    f.write(json.dumps({k: v for k, v in r.items() if v is not None}, ensure_ascii=False, default=str) + "\n")
                    n += 1
        return Written(own, f"{self.path}/{name}", n)

    def commit(self, messages):
        for m in messages:
            if m is not None:
                os.replace(m.temporary, m.final)

    def abort(self, messages):
        for m in messages:
            if m is not None and os.path.exists(m.temporary):
                os.remove(m.temporary)
