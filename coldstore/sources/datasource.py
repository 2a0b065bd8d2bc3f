"""spark.read.format("coldstore"): decoded blocks of an archive, with filters on bale_id and block_no pushed down.

Options: path (root of an archive), codec. One input partition per block file of the bales that the manifest
serves; files of other bales are never listed for reading, and rows of other blocks are skipped by row-group statistics.
"""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThanOrEqual, In, InputPartition, LessThanOrEqual

from coldstore.operators.codecs import Lookup, codec_of, index_of


class FilePart(InputPartition):
    def __init__(self, file: str, bale: int, pool: list) -> None:
        super().__init__(file)
        self.file, self.bale, self.pool = file, bale, pool


def filesystem(root: str):
    import pyarrow.fs

    return pyarrow.fs.FileSystem.from_uri(root)


class ArchiveReader(DataSourceReader):
    def __init__(self, options: dict) -> None:
        self.root, self.codec = options["path"], options.get("codec", "none")
        self.bales: set[int] | None = None
        self.low, self.high = None, None

    def pushFilters(self, filters):
        for f in filters:
            name = f.attribute[0] if len(f.attribute) == 1 else None
            if name == "bale_id" and isinstance(f, EqualTo | In):
                found = {f.value} if isinstance(f, EqualTo) else set(f.value)
                self.bales = found if self.bales is None else self.bales & found
            elif name == "block_no" and isinstance(f, EqualTo):
                self.low, self.high = f.value, f.value
            elif name == "block_no" and isinstance(f, GreaterThanOrEqual):
                self.low = f.value
            elif name == "block_no" and isinstance(f, LessThanOrEqual):
                self.high = f.value
            else:
                yield f
                continue

    def served(self) -> dict[int, dict]:
        """The latest manifest row of each bale, where it says serving."""
        import pyarrow.parquet as pq

        fs, root = filesystem(self.root)
        last: dict[int, dict] = {}
        for r in pq.read_table(f"{root}/manifest", filesystem=fs, partitioning=None).to_pylist():
            if r["bale_id"] not in last or (r["version"], r["attempt"]) > (last[r["bale_id"]]["version"], last[r["bale_id"]]["attempt"]):
                last[r["bale_id"]] = r
        return {n: r for n, r in last.items() if r["state"] == "serving" and (self.bales is None or n in self.bales)}

    def partitions(self):
        import pyarrow.fs

        fs, root = filesystem(self.root)
        out = []
        for n, r in sorted(self.served().items()):
            for info in fs.get_file_info(pyarrow.fs.FileSelector(f"{root}/blocks/attempt={r['attempt']}/bale_id={n}")):
                if info.base_name.endswith(".parquet") and not info.base_name.startswith((".", "_")):
                    out.append(FilePart(info.path, n, [(x["dict_id"], x["attempt"]) for x in r["pool"] or ()]))
        return out or [FilePart("", -1, [])]

    def read(self, partition):
        import pyarrow.parquet as pq

        if not partition.file:
            return
        fs, _ = filesystem(self.root)
        rules = [x for x in (("block_no", ">=", self.low) if self.low is not None else None, ("block_no", "<=", self.high) if self.high is not None else None) if x]
        table = pq.read_table(partition.file, filesystem=fs, filters=rules or None, columns=["block_no", "raw_len", "stored_len", "payload", "off_s", "len_s", "lit_s"], partitioning=None)
        dictionary = None
        if self.codec.startswith(("rd", "hybrid")):
            data = Lookup(self.root, {partition.bale: partition.pool}).get(partition.bale)
            dictionary = index_of(("source", self.root, tuple(partition.pool)), data)
        codec = codec_of(self.codec)
        for r in table.to_pylist():
            streams = (r["payload"],) if r["payload"] is not None else (r["off_s"], r["len_s"], r["lit_s"])
            yield (partition.bale, r["block_no"], r["raw_len"], r["stored_len"], bytearray(codec.decode(streams, r["raw_len"], dictionary)))


class ArchiveSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "coldstore"

    def schema(self) -> str:
        return "bale_id long, block_no long, raw_len int, stored_len int, payload binary"

    def reader(self, schema) -> DataSourceReader:
        return ArchiveReader(dict(self.options))


def register(spark) -> None:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(ArchiveSource)
