"""A Python data source for boxes of a mesh: one partition a file, the box pushed to Parquet statistics."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


def _fs(uri: str):
    import pyarrow.fs as pafs

    if uri.startswith("file:/"):
        return pafs.LocalFileSystem(), "/" + uri[5:].lstrip("/")
    return pafs.FileSystem.from_uri(uri)


class _File(InputPartition):
    def __init__(self, path: str):
        self.path = path


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.options = options

    def partitions(self) -> list[InputPartition]:
        import pyarrow.fs as pafs

        fs, folder = _fs(self.options["path"])
        return [_File(f.path) for f in fs.get_file_info(pafs.FileSelector(folder, recursive=True)) if f.path.endswith(".parquet")]

    def read(self, partition: _File) -> Iterator:
        import pyarrow.dataset as ds

        v = {k: float(self.options[k]) for k in ("x0", "x1", "y0", "y1", "e0", "e1")}
        f = ds.field
        box = (f("x") >= v["x0"]) & (f("x") <= v["x1"]) & (f("y") >= v["y0"]) & (f("y") <= v["y1"]) & (f("e_low") <= v["e1"]) & (f("e_high") > v["e0"])
        fs, _ = _fs(self.options["path"])
        yield from ds.dataset(partition.path, filesystem=fs, format="parquet").to_batches(columns=["node_id", "x", "y", "e_low", "e_high"], filter=box)


class MeshBoxSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "mesh_box"

    def schema(self) -> str:
        return "node_id long, x double, y double, e_low double, e_high double"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(dict(self.options))
