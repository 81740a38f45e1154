"""The stored index as a data source: ``spark.read.format("pairindex").option("within", 50_000).load(path)``.

Only the tiles whose corners in the manifest can hold a wanted row are listed, one partition a file, and files are
read in batches. The folder must be one that ``pyarrow.fs`` can open. Options, all optional:

* version: of the index; the newest otherwise
* fsets: wanted feature sets, comma-joined
* within: greatest distance; refused where it exceeds the radius the index keeps
* at_least: least score
"""

from __future__ import annotations

import sys

from pyspark import cloudpickle
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..model import PAIRS

# the readers run in Python workers that need not have this package
cloudpickle.register_pickle_by_value(sys.modules[__name__])

BATCH_ROWS = 65_536


class TileFile(InputPartition):
    def __init__(self, fset: int, path: str):
        self.fset, self.path = fset, path


class PairIndexReader(DataSourceReader):
    def __init__(self, options):
        if not options.get("path"):
            raise ValueError("pairindex needs a path")
        self.path, self.version = options["path"].rstrip("/"), options.get("version")
        self.fsets = None if options.get("fsets") is None else {int(f) for f in options["fsets"].split(",")}
        self.within = None if options.get("within") is None else float(options["within"])
        self.at_least = None if options.get("at_least") is None else float(options["at_least"])

    def _files(self, folder: str) -> list[str]:
        from pyarrow import fs

        store, base = fs.FileSystem.from_uri(folder)
        found = store.get_file_info(fs.FileSelector(base, allow_not_found=True))
        return sorted(f.path for f in found if f.type == fs.FileType.File and f.path.endswith(".parquet"))

    def _store(self):
        from pyarrow import fs

        return fs.FileSystem.from_uri(self.path)

    def _newest(self) -> int:
        from pyarrow import fs

        store, base = self._store()
        names = [f.base_name for f in store.get_file_info(fs.FileSelector(f"{base}/manifest", allow_not_found=True))]
        versions = [int(n.removeprefix("version=")) for n in names if n.startswith("version=")]
        for v in sorted(versions, reverse=True):
            if self._files(f"{self.path}/manifest/version={v}"):
                return v
        raise FileNotFoundError(f"no pair index at {self.path}")

    def _wanted(self, tile: dict) -> bool:
        if not tile["n"] or (self.fsets is not None and tile["fset"] not in self.fsets):
            return False
        return (self.within is None or tile["dmin"] <= self.within) and (self.at_least is None or tile["wmax"] >= self.at_least)

    def partitions(self) -> list[TileFile]:
        import pyarrow.parquet as pq

        store, _ = self._store()
        version = self._newest() if self.version is None else int(self.version)
        manifest = [f for f in self._files(f"{self.path}/manifest/version={version}")]
        if not manifest:
            raise FileNotFoundError(f"no version {version} of a pair index at {self.path}")
        tiles = [row for f in manifest for row in pq.ParquetFile(store.open_input_file(f)).read().to_pylist()]
        caps = [t["max_radius"] for t in tiles if t["max_radius"] is not None]
        if self.within is not None and caps and self.within > min(caps):
            raise ValueError(f"the index keeps pairs within {min(caps)} only")
        out = []
        for t in filter(self._wanted, tiles):
            folder = f"{self.path}/tiles/version={version}/fset={t['fset']}/nearest={int(t['nearest'])}/wband={t['wband']}/dband={t['dband']}"
            out += [TileFile(t["fset"], f) for f in self._files(folder)]
        return out

    def read(self, partition: TileFile):
        import pyarrow as pa
        import pyarrow.compute as pc
        import pyarrow.parquet as pq

        if partition is None:  # no tile is wanted
            return
        columns = ["obj_id", "feat_id", "d2", "d", "w", "is_nn"]
        store, _ = self._store()
        with store.open_input_file(partition.path) as source:
            # the distance is stored in indexes of before only
            for batch in pq.ParquetFile(source).iter_batches(BATCH_ROWS, columns=[c for c in columns if c != "d"]):
                batch = batch.append_column("d", pc.sqrt(pc.cast(batch["d2"], pa.float64(), safe=False)))
                if self.within is not None:
                    batch = batch.filter(pc.less_equal(batch["d"], self.within))
                if self.at_least is not None:
                    batch = batch.filter(pc.greater_equal(batch["w"], self.at_least))
                fset = pa.array([partition.fset] * batch.num_rows, pa.int32())
                yield pa.RecordBatch.from_arrays([fset, *[batch[c] for c in columns]], ["fset", *columns])


class PairIndexSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "pairindex"

    def schema(self) -> str:
        return PAIRS

    def reader(self, schema) -> PairIndexReader:
        return PairIndexReader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(PairIndexSource)
