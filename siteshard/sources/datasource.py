"""format('siteshard'): a site's table as a Python data source; format('siteshard_log'): its log as a stream.

Options: manifest (paths joined by ';'), site, view (mine, not_mine, all). One partition per file; files of other owners are
not opened. Batches travel as Arrow.
"""

from __future__ import annotations

import json
from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceStreamReader, InputPartition
from pyspark.sql.types import StructType


class SiteTable(DataSource):
    @classmethod
    def name(cls) -> str:
        return "siteshard"

    def schema(self) -> str:
        return self.options["schema"]

    def reader(self, schema: StructType) -> DataSourceReader:
        return _Reader(self.options, schema)


class _File(InputPartition):
    def __init__(self, root: str, path: str, owner: str) -> None:
        self.root, self.path, self.owner = root, path, owner


def _open(root: str):
    """File system and path of a manifest entry, local or remote."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(root) if ":" in root else (fs.LocalFileSystem(), root)


class _Reader(DataSourceReader):
    def __init__(self, options: dict, schema: StructType) -> None:
        self.paths, self.site, self.view, self.schema = options["manifest"].split(";"), options.get("site", ""), options.get("view", "all"), schema

    def partitions(self) -> list[InputPartition]:
        import urllib.parse

        from pyarrow import fs

        out = []
        for path in self.paths:
            files, base = _open(path)
            for info in files.get_file_info(fs.FileSelector(base, recursive=True)):
                name = info.path
                if not name.endswith(".parquet"):
                    continue
                owner = urllib.parse.unquote(name.split("/owner=")[1].split("/")[0]) if "/owner=" in name else ""
                if self.view == "all" or (owner == self.site) == (self.view == "mine"):
                    out.append(_File(path, name, owner))
        return out or [_File("", "", "")]

    def read(self, partition: _File) -> Iterator:
        import pyarrow as pa
        import pyarrow.parquet as pq

        if not partition.path:
            return
        names = [f.name for f in self.schema.fields]
        with _open(partition.root)[0].open_input_file(partition.path) as f:
            for batch in pq.ParquetFile(f).iter_batches(columns=[n for n in names if n != "owner"]):
                arrays = [pa.array([partition.owner] * batch.num_rows) if n == "owner" else batch.column(n) for n in names]
                yield pa.RecordBatch.from_arrays(arrays, names=names)


class SiteLog(DataSource):
    """Options: root of a site's store, table, schema (JSON). An offset is the number of a manifest."""

    @classmethod
    def name(cls) -> str:
        return "siteshard_log"

    def schema(self) -> StructType:
        return StructType.fromJson(json.loads(self.options["schema"]))

    def streamReader(self, schema: StructType) -> DataSourceStreamReader:
        return _LogReader(self.options, schema)


class _LogReader(DataSourceStreamReader):
    def __init__(self, options: dict, schema: StructType) -> None:
        self.root, self.table, self.schema = options["root"], options["table"], schema

    def _manifest(self, version: int) -> dict:
        files, base = _open(self.root)
        with files.open_input_stream(f"{base}/manifests/{version}") as f:
            return json.loads(f.read())

    def _seen(self) -> int:
        """The newest manifest that readers see."""
        from pyarrow import fs

        files, base = _open(self.root)
        numbers = sorted((int(i.base_name) for i in files.get_file_info(fs.FileSelector(f"{base}/manifests", allow_not_found=True)) if i.base_name.isdigit()), reverse=True)
        for number in numbers:
            found = self._manifest(number)
            if "decision" not in found or files.get_file_info(_open(found["decision"])[1]).type != fs.FileType.NotFound:
                return number
        return 0

    def initialOffset(self) -> dict:
        return {"version": 0}

    def latestOffset(self) -> dict:
        return {"version": self._seen()}

    def partitions(self, start: dict, end: dict) -> list[InputPartition]:
        from pyarrow import fs

        paths = [self._manifest(o["version"])["tables"].get(f"log_{self.table}", []) if o["version"] else [] for o in (start, end)]
        site = self.root.rstrip("/").rsplit("/", 1)[1].replace("_", " ")
        out = []
        for path in paths[1]:
            if path not in paths[0]:
                files, base = _open(path)
                for info in files.get_file_info(fs.FileSelector(base, recursive=True)):
                    if info.path.endswith(".parquet") and f"/owner={site}/" in info.path:
                        out.append(_File(path, info.path, site))
        return out or [_File("", "", "")]

    def read(self, partition: _File) -> Iterator:
        return _Reader.read(self, partition)  # type: ignore[arg-type]
