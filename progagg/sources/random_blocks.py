"""A data source of block files in random order, for batch reads and for streams that advance by blocks."""

from __future__ import annotations

import json
from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceStreamReader, EqualTo, Filter, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual
from pyspark.sql.types import StructType


def permuted(paths: list[str], seed: str, order: str = "random") -> list[str]:
    """Block files in the order they are drawn: by md5 of seed and position, or as stored."""
    import hashlib

    ranked = list(enumerate(sorted(paths)))
    if order == "random":
        ranked.sort(key=lambda x: (hashlib.md5(f"{seed}:{x[0]}".encode()).hexdigest(), x[0]))
    return [p for _, p in ranked]


class _Block(InputPartition):
    def __init__(self, path: str, rank: int):
        self.path, self.rank = path, rank


def _read(block: _Block, names: list[str]) -> Iterator:
    import pyarrow as pa
    import pyarrow.parquet as pq
    from pyarrow import fs

    files, path = fs.FileSystem.from_uri(block.path) if "://" in block.path or block.path.startswith("file:") else (fs.LocalFileSystem(), block.path)
    own = [n for n in names if n != "block_rank"]
    with files.open_input_file(path) as f:
        for batch in pq.ParquetFile(f).iter_batches(columns=own):
            columns = [batch.column(n) if n != "block_rank" else pa.array([block.rank] * batch.num_rows, pa.int64()) for n in names]
            yield pa.RecordBatch.from_arrays(columns, names=names)


class BlockSampleSource(DataSource):
    """Options: ``paths`` (JSON list of block files), ``seed``, ``order``, ``first`` (blocks of a batch read), ``blocks_per_step``, and
    ``pushdown`` for sessions with spark.sql.python.filterPushdown.enabled: filters on ``block_rank`` then choose files.

    The schema is the files' with ``block_rank``, the place of the block in the drawing.
    """

    @classmethod
    def name(cls) -> str:
        return "random_blocks"

    def schema(self) -> StructType:
        raise ValueError("give the schema of the block files, with block_rank bigint")

    def reader(self, schema: StructType) -> DataSourceReader:
        return (_FilteringReader if self.options.get("pushdown", "false") == "true" else _BatchReader)(self.options, schema)

    def streamReader(self, schema: StructType) -> DataSourceStreamReader:
        return _StreamReader(self.options, schema)


class _Common:
    def __init__(self, options, schema: StructType):
        self.paths = permuted(json.loads(options["paths"]), options.get("seed", "42"), options.get("order", "random"))
        self.names = [f.name for f in schema.fields]
        self.step = int(options.get("blocks_per_step", "1"))
        self.first = int(options.get("first", str(len(self.paths))))

    def blocks(self, start: int, end: int) -> list[_Block]:
        return [_Block(self.paths[k], k + 1) for k in range(start, min(end, len(self.paths)))]

    def read(self, partition: _Block) -> Iterator:
        return _read(partition, self.names)


class _BatchReader(_Common, DataSourceReader):
    low, high = 1, 1 << 62

    def partitions(self):
        return self.blocks(max(0, self.low - 1), min(self.first, self.high))


class _FilteringReader(_BatchReader):
    """Filters on ``block_rank`` choose the files that are opened."""

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:
        """Takes bounds of ``block_rank``; Spark applies the others."""
        for f in filters:
            ours = getattr(f, "attribute", None) == ("block_rank",) and isinstance(getattr(f, "value", None), int)
            if ours and isinstance(f, (EqualTo, LessThan, LessThanOrEqual, GreaterThan, GreaterThanOrEqual)):
                if isinstance(f, (EqualTo, GreaterThanOrEqual, GreaterThan)):
                    self.low = max(self.low, f.value + isinstance(f, GreaterThan))
                if isinstance(f, (EqualTo, LessThanOrEqual, LessThan)):
                    self.high = min(self.high, f.value - isinstance(f, LessThan))
            else:
                yield f


class _StreamReader(_Common, DataSourceStreamReader):
    """The offset is the number of blocks drawn; every trigger draws ``blocks_per_step`` more."""

    drawn = 0

    def initialOffset(self) -> dict:
        return {"blocks": 0}

    def latestOffset(self) -> dict:
        self.drawn = min(self.drawn + self.step, len(self.paths))
        return {"blocks": self.drawn}

    def partitions(self, start: dict, end: dict):
        self.drawn = max(self.drawn, end["blocks"])  # after a restart the drawing goes on where it stopped
        return self.blocks(start["blocks"], end["blocks"])

    def commit(self, end: dict) -> None:
        pass
