"""Token ids in Arrow stream files of equal-length sequences with masks.

The id stream of a partition (documents in ascending id order, an end id after each) is cut into sequences of
``length`` ids: a fixed-size-list column ``ids`` beside a fixed-size-list ``mask`` (true for an id, false for padding at the
file's end; one bit each). Record batches hold equally many sequences, so ``TokenFile`` maps a file into memory and gives any
sequence and mask by its number without a copy. Ids take 16 bits where the vocabulary allows, else 32. Beside each file
lies an index stream with every document's id, offset and number of ids.

Texts are sorted once, by ranges of (id, hash of the text) so that a repeated id is split too; each range is encoded and
written in one task. Files appear by renaming a finished temporary, so a repeated task replaces its own file with the same content.
Defined cases: null or empty text has the end id alone; repeated ids stand next to each other; an empty table gives no rows.
"""

from __future__ import annotations

import uuid
import zlib

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bpe, common

END = 2
_LIBRARY: dict[str, object] = {}


class LibraryEncoder:
    """Ids by the tokenizers library; units between blanks, which its pre-tokenizer never joins, are remembered. The
    new units of a batch of texts are encoded together as one text and cut apart by the lengths of their tokens."""

    def __init__(self, path: str, remember: int = 400_000):
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tok = Tokenizer.from_file(path)
        self.tok.no_padding()
        self.tok.no_truncation()
        self.size = max(self.tok.get_vocab_size(), END + 1)
        self.kind = np.dtype("<u2") if self.size <= 1 << 16 else np.dtype("<u4")
        self.special = tuple(x.content for x in self.tok.get_added_tokens_decoder().values())
        letters = bpe.byte_letters()
        self.lengths = np.zeros(self.size, np.int64)
        for token, i in self.tok.get_vocab().items():
            self.lengths[i] = len(token) if all(c in letters for c in token) else len(token.encode())
        self.units: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}
        self.remember = remember

    def _ids(self, texts: list[str]) -> list[np.ndarray]:
        return [np.array(x.ids, self.kind) for x in self.tok.encode_batch_fast(texts, add_special_tokens=False)]

    def _learn(self, units: set[str]) -> None:
        new = []
        for u in units:
            if (x := self.older.get(u)) is not None:
                self.units[u] = x
            else:
                new.append(u)
        inner = [u for u in new if u[0] in " \n" and u[-1] not in " \n"]  # as they stand inside a text
        if inner:
            (ids,) = self._ids(["".join(inner)])
            sizes = np.fromiter((len(u.encode()) for u in inner), np.int64, len(inner))
            cuts = np.searchsorted(np.cumsum(self.lengths[ids]), np.cumsum(sizes)) + 1
            raw, wide, at = ids.tobytes(), self.kind.itemsize, 0
            for u, end in zip(inner, (cuts * wide).tolist()):
                self.units[u] = raw[at:end]
                at = end
        alone = [u for u in new if not (u[0] in " \n" and u[-1] not in " \n")]
        self.units.update(zip(alone, (x.tobytes() for x in self._ids(alone))))

    def encode(self, texts: list[str]) -> list[bytes]:
        """The ids of each text as bytes of ``kind``."""
        if len(self.units) > self.remember:  # what is still in use comes back from the older generation
            self.units, self.older = {}, self.units
        split = [None if bpe.OTHER_SPACE.search(t) or any(s in t for s in self.special) else bpe.UNITS.findall(t) for t in texts]
        missing = set().union(*[x for x in split if x]).difference(self.units)
        if missing:
            self._learn(missing)
        whole = iter(self._ids([t for t, x in zip(texts, split) if x is None]))
        get = self.units.__getitem__
        return [next(whole).tobytes() if x is None else b"".join(map(get, x)) for x in split]


def library(path: str) -> LibraryEncoder:
    if path not in _LIBRARY:
        _LIBRARY[path] = LibraryEncoder(path)
    return _LIBRARY[path]


_INDEX = pa.schema([("doc_id", pa.int64()), ("offset", pa.int64()), ("n", pa.int64())])


def _write(folder: str, path: str, length: int, group: int):
    def run(batches):
        from pyspark import TaskContext

        enc = library(path)
        number = pa.uint16() if enc.kind.itemsize == 2 else pa.uint32()
        kind = pa.schema([("ids", pa.list_(number, length)), ("mask", pa.list_(pa.bool_(), length))])
        end = np.array([END], enc.kind).tobytes()
        fs, root = pafs.FileSystem.from_uri(folder)
        fs.create_dir(root, recursive=True)
        part = TaskContext.get().partitionId()
        tmp = f"{root}/.tmp-{uuid.uuid4().hex}"
        rest, total = np.empty(0, enc.kind), 0
        with fs.open_output_stream(tmp + "-s") as so, fs.open_output_stream(tmp + "-i") as io, pa.ipc.new_stream(so, kind) as sw, pa.ipc.new_stream(io, _INDEX) as iw:

            def put(ids, mask):
                sw.write_batch(pa.record_batch([pa.FixedSizeListArray.from_arrays(pa.array(ids, number), length), pa.FixedSizeListArray.from_arrays(mask, length)], schema=kind))

            step = length * group
            full = pa.array(np.ones(step, bool))
            for batch in common.slices(batches, 500):
                if not batch.num_rows:
                    continue
                docs = [x + end for x in enc.encode(common.as_text(batch.column(1)))]
                sizes = np.array([len(x) for x in docs], np.int64) // enc.kind.itemsize
                iw.write_batch(pa.record_batch([batch.column(0), pa.array(total + np.cumsum(sizes) - sizes), pa.array(sizes)], schema=_INDEX))
                total += int(sizes.sum())
                rest, at = np.concatenate([rest, np.frombuffer(b"".join(docs), enc.kind)]), 0
                while len(rest) - at >= step:
                    put(rest[at : at + step], full)
                    at += step
                rest = rest[at:].copy()
            if len(rest):
                pad = -len(rest) % length
                put(np.append(rest, np.zeros(pad, enc.kind)), pa.array(np.append(np.ones(len(rest), bool), np.zeros(pad, bool))))
        if total:
            fs.move(tmp + "-s", f"{root}/seq-{part:06d}.arrows")
            fs.move(tmp + "-i", f"{root}/seq-{part:06d}.index.arrows")
            yield pa.record_batch([pa.array([part], pa.int32()), pa.array([total], pa.int64())], names=["part", "total"])
        else:
            fs.delete_file(tmp + "-s")
            fs.delete_file(tmp + "-i")

    return run


def write_tokens(docs: DataFrame, folder: str, path: str | None = None, length: int = 1024, group: int = 64) -> list[tuple[int, int]]:
    """Writes the files; returns (file number, ids) in order, one pair a file."""
    source = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    tasks = max(source.rdd.getNumPartitions(), docs.sparkSession.sparkContext.defaultParallelism)
    h = F.xxhash64("text")
    ordered = source.repartitionByRange(tasks, F.col("doc_id"), h).sortWithinPartitions(F.col("doc_id"), h)
    return sorted((r[0], r[1]) for r in ordered.mapInArrow(_write(folder, path or bpe.default_tokenizer(), length, group), "part int, total bigint").collect())


class TokenFile:
    """One file mapped into memory: any sequence and its mask by number, in constant time and without a copy."""

    def __init__(self, path: str):
        self.table = pa.ipc.open_stream(pa.memory_map(path)).read_all()
        chunks = self.table.column("ids").chunks
        self.first = np.cumsum([0] + [len(c) for c in chunks])

    def __len__(self) -> int:
        return int(self.first[-1])

    def _part(self, column: str, i: int) -> pa.Array:
        if not 0 <= i < len(self):
            raise IndexError(i)
        chunk = int(np.searchsorted(self.first, i, side="right")) - 1
        lists = self.table.column(column).chunk(chunk)
        length, at = lists.type.list_size, i - int(self.first[chunk])
        return lists.values.slice((lists.offset + at) * length, length)

    def sequence(self, i: int) -> np.ndarray:
        """A view into the mapped file."""
        return self._part("ids", i).to_numpy(zero_copy_only=True)

    def mask(self, i: int) -> pa.Array:
        """Bits in the mapped file, as an Arrow array."""
        return self._part("mask", i)


def _read(folder: str, starts: dict[int, int]):
    def run(batches):
        fs, root = pafs.FileSystem.from_uri(folder)
        for b in batches:
            for part in b.column(0).to_pylist():
                with fs.open_input_file(f"{root}/seq-{part:06d}.arrows") as s, fs.open_input_file(f"{root}/seq-{part:06d}.index.arrows") as i, pa.ipc.open_stream(s) as seqs:
                    held, base = np.empty(0, seqs.schema.field("ids").type.value_type.to_pandas_dtype()), 0  # ids from offset base on

                    for rows in pa.ipc.open_stream(i):
                        crcs = []
                        for off, n in zip(rows.column(1).to_pylist(), rows.column(2).to_pylist()):
                            parts = [held[off - base :]]
                            have = len(parts[0])
                            while have < n:
                                got = seqs.read_next_batch()
                                ids = got.column(0).flatten().to_numpy(zero_copy_only=True)[got.column(1).flatten().to_numpy(zero_copy_only=False)]
                                parts.append(ids)
                                have += len(ids)
                            held, base = np.concatenate(parts), off
                            crcs.append(zlib.crc32(held[:n].astype("<u4").tobytes()))
                        yield pa.record_batch([rows.column(0), pa.array(np.asarray(rows.column(1)) + starts[part]), rows.column(2), pa.array(crcs, pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    return run


def read_digest(spark, folder: str, files: list[tuple[int, int]]) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32) from the files."""
    starts, at = {}, 0
    for part, total in files:
        starts[part], at = at, at + total
    schema = "doc_id bigint, start bigint, n_tokens bigint, ids_crc32 bigint"
    if not files:
        return spark.createDataFrame([], schema)
    parts = spark.createDataFrame([(p,) for p, _ in files], "part int").repartition(len(files))
    return parts.mapInArrow(_read(folder, starts), schema)


def round_trip(docs: DataFrame) -> DataFrame:
    folder = common.work_folder(docs.sparkSession, "token-files")
    return read_digest(docs.sparkSession, folder, write_tokens(docs, folder))
