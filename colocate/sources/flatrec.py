"""Flat record files: fixed-width items in one binary file, an index of record offsets beside it, and optional XML metadata.

<name>         items, little-endian, record after record
<name>_ids     8-byte record ids
<name>_index   8-byte byte offsets of the records; one value only: all records have that length
<name>_meta    one XML element for each record, passed through unaltered
<name>_places  8-byte byte offsets of the XML elements

Each writing task adds one such set under the data set's folder, which may be on any file system that Arrow knows (a path, or a
URI such as file:, hdfs:, s3:, gs:); readers are split by index ranges. Files get their names when the whole job has succeeded; only then
does an overwrite delete what was there, and a failed job leaves nothing.
"""

from __future__ import annotations

import uuid
from array import array
from xml.sax.saxutils import escape, unescape

from pyarrow import fs
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, InputPartition, WriterCommitMessage

#: Item widths and kinds: name -> array typecode, Spark type.
ITEM_TYPES = {"int1": ("b", "tinyint"), "int2": ("h", "smallint"), "int4": ("i", "int"), "int8": ("q", "bigint"), "float4": ("f", "float"), "float8": ("d", "double")}
RECORDS_A_SPLIT = 50_000


class _Split(InputPartition):
    def __init__(self, path: str, first: int, last: int):
        self.path, self.first, self.last = path, first, last


class _Wrote(WriterCommitMessage):
    def __init__(self, name: str):
        self.name = name


TAILS = ("_ids", "_places", "_meta", "_index", "")


class Folder:
    """A folder of a file system."""

    def __init__(self, path: str):
        self.uri = path
        if "://" in path or path.startswith("file:"):
            self.fs, self.path = fs.FileSystem.from_uri("file://" + path.removeprefix("file:").removeprefix("//") if path.startswith("file:") else path)
        else:
            self.fs, self.path = fs.LocalFileSystem(), path

    def names(self) -> list[str]:
        return sorted(f.base_name for f in self.fs.get_file_info(fs.FileSelector(self.path, allow_not_found=True)) if f.type == fs.FileType.File)

    def size(self, name: str) -> int:
        return max(self.fs.get_file_info(f"{self.path}/{name}").size or 0, 0)

    def read(self, name: str, at: int, n: int) -> bytes:
        with self.fs.open_input_file(f"{self.path}/{name}") as f:
            return f.read_at(max(n, 0), at)

    def numbers(self, name: str, first: int, n: int) -> list[int]:
        return array("q", self.read(name, 8 * first, 8 * n)).tolist()

    def write(self, name: str, data: bytes) -> None:
        with self.fs.open_output_stream(f"{self.path}/{name}") as f:
            f.write(data)

    def rename(self, old: str, new: str) -> None:
        self.fs.move(f"{self.path}/{old}", f"{self.path}/{new}")

    def delete(self, name: str) -> None:
        self.fs.delete_file(f"{self.path}/{name}")


class FlatRecordSource(DataSource):
    """Options: path, itemType (see ITEM_TYPES), fixed ('true': all records have one length)."""

    @classmethod
    def name(cls) -> str:
        return "flatrec"

    def schema(self) -> str:
        return f"record_id bigint, items array<{ITEM_TYPES[self.options.get('itemType', 'int8')][1]}>, meta string"

    def reader(self, schema):
        return FlatRecordReader(self.options)

    def writer(self, schema, overwrite):
        return FlatRecordWriter(self.options, overwrite)


class FlatRecordReader(DataSourceReader):
    def __init__(self, options):
        self.path, self.code = options["path"], ITEM_TYPES[options.get("itemType", "int8")][0]

    def _count(self, folder: Folder, base: str) -> tuple[int, int]:
        """(records, fixed length in bytes or 0)."""
        n, size = folder.size(base + "_index") // 8, folder.size(base)
        length = folder.numbers(base + "_index", 0, 1)[0] if n == 1 and size else 0
        return (size // length, length) if length else (n, 0)

    def partitions(self):
        out, folder = [], Folder(self.path)
        for name in folder.names():
            if name.endswith("_index"):
                base = name.removesuffix("_index")
                n, _ = self._count(folder, base)
                out += [_Split(base, a, min(a + RECORDS_A_SPLIT, n)) for a in range(0, n, RECORDS_A_SPLIT)]
        return out

    def read(self, split):
        folder, base = Folder(self.path), split.path
        n, length = self._count(folder, base)
        wanted = split.last - split.first

        def edges(name: str, end: str) -> list[int]:
            """Byte offsets of the wanted records and of what follows; the last record ends where its file ends."""
            got = folder.numbers(name, split.first, wanted + (split.last < n))
            return got if split.last < n else [*got, folder.size(end)]

        at = [k * length for k in range(split.first, split.last + 1)] if length else edges(base + "_index", base)
        ids = folder.numbers(base + "_ids", split.first, wanted)
        raw, metas = folder.read(base, at[0], at[-1] - at[0]), [None] * wanted
        if folder.size(base + "_places"):
            place = edges(base + "_places", base + "_meta")
            text = folder.read(base + "_meta", place[0], place[-1] - place[0])
            metas = [unescape(text[a - place[0] : b - place[0]].decode().strip()[8:-9], {"&#10;": "\n"}) for a, b in zip(place, place[1:], strict=False)]
        for k, record in enumerate(ids):
            yield record, array(self.code, raw[at[k] - at[0] : at[k + 1] - at[0]]).tolist(), metas[k]


class FlatRecordWriter(DataSourceWriter):
    def __init__(self, options, overwrite: bool):
        self.path, self.code, self.fixed = options["path"], ITEM_TYPES[options.get("itemType", "int8")][0], options.get("fixed", "false") == "true"
        self.job, self.overwrite = f"part-{uuid.uuid4().hex}", overwrite
        folder = Folder(self.path)
        folder.fs.create_dir(folder.path, recursive=True)

    def write(self, rows):
        folder, base = Folder(self.path), f"{self.job}-{uuid.uuid4().hex}"
        offset, length, place, n = 0, None, 0, 0
        index, ids, places, metas, any_meta = array("q"), array("q"), array("q"), [], False
        with folder.fs.open_output_stream(f"{folder.path}/{base}.tmp") as f:
            for record, items, meta in rows:
                raw = array(self.code, items).tobytes()
                if self.fixed and length not in (None, len(raw)):
                    raise ValueError("records of one length are needed")
                length = len(raw)
                f.write(raw)
                line = f"<record>{escape(meta or '').replace(chr(10), '&#10;')}</record>\n".encode()
                index.append(offset)
                ids.append(record)
                places.append(place)
                metas.append(line)
                any_meta = any_meta or meta is not None
                offset, place, n = offset + len(raw), place + len(line), n + 1
        if not n:
            folder.delete(base + ".tmp")
            return _Wrote("")
        folder.write(base + "_ids.tmp", ids.tobytes())
        folder.write(base + "_index.tmp", array("q", [length]).tobytes() if self.fixed else index.tobytes())
        if any_meta:
            folder.write(base + "_meta.tmp", b"".join(metas))
            folder.write(base + "_places.tmp", places.tobytes())
        return _Wrote(base)

    def commit(self, messages):
        """Files of the tasks that counted get their names; those of lost attempts, and after an overwrite the earlier ones, go."""
        folder, done = Folder(self.path), {m.name for m in messages if m is not None and m.name}
        there = folder.names()
        for base in sorted(done):
            for tail in TAILS:
                if f"{base}{tail}.tmp" in there:
                    folder.rename(f"{base}{tail}.tmp", base + tail)
        for name in there:
            left_over = name.startswith(self.job) and not any(name.startswith(base) for base in done)
            if left_over or self.overwrite and not name.startswith(self.job):
                folder.delete(name)

    def abort(self, messages):
        folder = Folder(self.path)
        for name in folder.names():
            if name.startswith(self.job):
                folder.delete(name)


def register(spark) -> None:
    spark.dataSource.register(FlatRecordSource)
