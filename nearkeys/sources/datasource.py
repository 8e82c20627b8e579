"""A Python data source over packed shards: decoded keys, one input partition per shard file.

    spark.dataSource.register(HammingIndex)
    spark.read.format("hamming_index").option("path", folder).option("spec", spec_text(spec)).load()

Option ``part`` reads the shards of one part only.  ``path`` must be one that every executor can
open (the reader runs in Python workers).
"""

from __future__ import annotations

import json
from dataclasses import asdict

import numpy as np
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from nearkeys.operators.kernels import Shard, Spec


def spec_text(spec: Spec) -> str:
    return json.dumps(asdict(spec))


class _File(InputPartition):
    def __init__(self, path: str):
        self.path = path


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.folder, self.spec = options["path"], Spec(**json.loads(options["spec"]))
        self.spec.segments = [tuple(s) for s in self.spec.segments]
        self.part = int(options["part"]) if options.get("part") is not None else None

    def partitions(self):
        from pyarrow import fs

        system, base = fs.FileSystem.from_uri(self.folder)
        return [_File(i.path) for i in system.get_file_info(fs.FileSelector(base)) if i.path.endswith(".parquet")]

    def read(self, partition):
        import pyarrow.parquet as pq
        from pyarrow import fs

        system, _ = fs.FileSystem.from_uri(self.folder)
        with system.open_input_file(partition.path) as f:
            for row in pq.read_table(f).to_pylist():
                if self.part is not None and row["part"] != self.part:
                    continue
                shard = Shard(row, self.spec)
                config = shard.directory.decode() + np.uint64(shard.base)
                for key in shard.key_at(np.arange(shard.n), config).view(np.int64).tolist():
                    yield row["part"], key


class HammingIndex(DataSource):
    """Keys of a packed index as rows (part, key)."""

    @classmethod
    def name(cls):
        return "hamming_index"

    def schema(self):
        return "part int, key long"

    def reader(self, schema):
        return _Reader(self.options)
