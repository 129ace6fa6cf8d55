"""Compact token files: one zstandard frame per document under one shared dictionary.

The id arrays of all documents are serialised once into the shared folder. Every task
trains a partial dictionary on all the arrays it wrote; partial dictionaries are merged
in a tree until one is left, so the dictionary has seen each document and no node holds
more than `fan_in` partial ones. Each document is then compressed alone and appended to
the pack of its task, a binary file of frames only. The index has the pack, offset and
length of every frame and the dictionary's hash, so one short document is read back by
one seek, without its neighbours. A store is a folder:

    packs/pack-00000.bin ...   frames, one after another
    index/                     Parquet: id, n_tokens, pack, offset, length, dict_hash
    dictionary/                Parquet: dict_hash, id_bytes (width of a serialised id), content

A task writes its pack under a name of its own and moves it into place when it is whole, so
a task that is run again leaves the same file. The folder must be one that all
executors reach and `pyarrow.fs` opens: a mounted path, hdfs:// or an object store.

Null text gives no frame and null counts, empty text a frame of no tokens. Repeated
rows get a frame each. Only the named columns are read. An empty table gives an empty index.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import bpe
from .support import discard, scratch_path, staged

DICT_BYTES = 112_640
PART_BYTES = 32_768
FAN_IN = 64
LEVEL = 3


def id_dtype(vocab_size: int):
    return np.dtype("<u2") if vocab_size <= 1 << 16 else np.dtype("<u4")


def train(samples: list[bytes], size: int) -> bytes:
    """A zstandard dictionary of at most `size` bytes, smaller where the samples are few; where they can't be trained on, raw content with an equal share of each."""
    import zstandard

    samples = [s for s in samples if s]
    total = sum(map(len, samples))
    if total <= size:
        return b"".join(samples)
    try:
        return zstandard.train_dictionary(min(size, max(1024, total // 4)), samples, k=256, d=8).as_bytes()
    except zstandard.ZstdError:
        return b"".join(s[:max(1, len(s) * size // total)] for s in samples)[:size]


def cut(samples: list[bytes], most: int = 4096) -> list[bytes]:
    return [s[i:i + most] for s in samples for i in range(0, len(s), most)]


def serialise(docs: DataFrame, id_col: str, text_col: str, vocab: str) -> DataFrame:
    """(id, n_tokens, raw ids, partial): token bytes of every row, and a last row per task with its partial dictionary."""
    schema = T.StructType([
        T.StructField(id_col, docs.schema[id_col].dataType), T.StructField("n_tokens", T.IntegerType()),
        T.StructField("raw", T.BinaryType()), T.StructField("partial", T.BinaryType())])

    def run(batches):
        enc = bpe.encoder(vocab)
        kind = id_dtype(len(enc.vocab))
        partials, samples, held = [], [], 0
        id_type = None
        for batch in batches:
            id_type = batch.schema.field(0).type
            given = batch.column(1).is_valid().to_numpy(zero_copy_only=False)
            for lo, hi, texts in bpe.text_batches(batch):
                ids, tb, *_ = enc.encode(texts)
                blob, at = ids.astype(kind).tobytes(), (tb * kind.itemsize).tolist()
                raw = [blob[a:b] if g else None for a, b, g in zip(at, at[1:], given[lo:hi])]
                n = [int(x) if g else None for x, g in zip(np.diff(tb), given[lo:hi])]
                samples += [r for r in raw if r]
                held += len(blob)
                if held > 16 << 20:
                    partials.append(train(cut(samples), PART_BYTES))
                    samples, held = [], 0
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(lo, hi - lo), pa.array(n, pa.int32()), pa.array(raw, pa.binary()),
                     pa.nulls(hi - lo, pa.binary())], names=[id_col, "n_tokens", "raw", "partial"])
        if samples:
            partials.append(train(cut(samples), PART_BYTES))
        if partials:
            k = len(partials)
            yield pa.RecordBatch.from_arrays(
                [pa.nulls(k, id_type), pa.nulls(k, pa.int32()), pa.nulls(k, pa.binary()), pa.array(partials, pa.binary())],
                names=[id_col, "n_tokens", "raw", "partial"])

    return docs.select(id_col, text_col).mapInArrow(run, schema)


def merge_partials(partials: DataFrame, fan_in: int = FAN_IN) -> bytes:
    """Tree merge of partial dictionaries (column partial) into one of at most DICT_BYTES."""
    level = partials.select("partial")
    n = level.count()
    while n > fan_in:
        groups = -(-n // fan_in)

        def fold(key, t):
            return pa.table({"partial": pa.array([train(cut(t.column("partial").to_pylist(), 512), PART_BYTES)], pa.binary())})

        level = staged(level.groupBy(F.pmod(F.xxhash64("partial"), F.lit(groups)).alias("g")).applyInArrow(fold, "partial binary"), "dict")
        n = level.count()
    last = sorted(bytes(r[0]) for r in level.collect())  # at most fan_in rows of PART_BYTES
    return train(cut(last, 512), DICT_BYTES)


def dictionary_hash(content: bytes) -> str:
    return hashlib.sha256(content).hexdigest()


def _codec(content: bytes):
    import zstandard

    if not content:
        return zstandard.ZstdCompressor(level=LEVEL), zstandard.ZstdDecompressor()
    d = zstandard.ZstdCompressionDict(content)
    d.precompute_compress(level=LEVEL)
    return zstandard.ZstdCompressor(level=LEVEL, dict_data=d), zstandard.ZstdDecompressor(dict_data=d)


def _fs(path: str):
    """(file system, path in it) of a folder given as path or URI."""
    from pyarrow import fs

    if path.startswith("file:"):
        path = "/" + path[5:].lstrip("/")
    return fs.FileSystem.from_uri(path)


def pack_name(number: int) -> str:
    return f"pack-{number:05d}.bin"


def write_packs(tokens: DataFrame, content: bytes, id_bytes: int, path: str, id_col: str = "doc_id") -> None:
    """The store of rows (id, n_tokens, raw) in an empty folder: packs, index and dictionary."""
    spark, name = tokens.sparkSession, dictionary_hash(content)
    schema = T.StructType([
        T.StructField(id_col, tokens.schema[id_col].dataType), T.StructField("n_tokens", T.IntegerType()),
        T.StructField("pack", T.IntegerType()), T.StructField("offset", T.LongType()), T.StructField("length", T.IntegerType()),
        T.StructField("dict_hash", T.StringType())])

    def run(batches):
        from pyspark import TaskContext

        ctx = TaskContext.get()
        pack = ctx.partitionId()
        system, folder = _fs(f"{path}/packs")
        system.create_dir(folder, recursive=True)
        own = f"{folder}/_{pack_name(pack)}.{ctx.taskAttemptId()}"
        comp, _ = _codec(content)
        at, any_rows = 0, False
        with system.open_output_stream(own) as out:
            for batch in batches:
                frames = [None if r is None else comp.compress(r) for r in batch.column(2).to_pylist()]
                for f in frames:
                    if f is not None:
                        out.write(f)
                size = np.array([len(f or b"") for f in frames], dtype=np.int64)
                offset = at + np.cumsum(size) - size
                at += int(size.sum())
                any_rows |= bool(frames)
                none = np.array([f is None for f in frames], dtype=bool)
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0), batch.column(1), pa.array(np.full(len(frames), pack, dtype=np.int32)),
                     pa.array(offset, mask=none), pa.array(size.astype(np.int32), mask=none), pa.array([name] * len(frames), pa.string())],
                    names=[f.name for f in schema])
        if any_rows:
            system.move(own, f"{folder}/{pack_name(pack)}")
        else:
            system.delete_file(own)

    spark.createDataFrame([(name, id_bytes, bytearray(content))], "dict_hash string, id_bytes int, content binary").coalesce(1).write.parquet(f"{path}/dictionary")
    tokens.select(id_col, "n_tokens", "raw").mapInArrow(run, schema).write.parquet(f"{path}/index")


def read_index(spark, path: str) -> DataFrame:
    return spark.read.parquet(f"{path}/index")


def read_frames(spark, path: str) -> DataFrame:
    """The index with the frames from the packs: (id, n_tokens, pack, offset, length, frame, dict_hash)."""
    index = read_index(spark, path)
    id_col = index.columns[0]
    schema = T.StructType([*index.schema.fields[:5], T.StructField("frame", T.BinaryType()), index.schema["dict_hash"]])

    def run(batches):
        system, folder = _fs(f"{path}/packs")
        name, file = None, None
        for batch in batches:
            frames = []
            for pack, offset, length in zip(*(batch.column(i).to_pylist() for i in (2, 3, 4))):
                if offset is None:
                    frames.append(None)
                    continue
                if pack != name:
                    name, file = pack, system.open_input_file(f"{folder}/{pack_name(pack)}")
                frames.append(file.read_at(length, offset))
            yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in range(5)), pa.array(frames, pa.binary()), batch.column(5)], names=[f.name for f in schema])

    return index.select(id_col, "n_tokens", "pack", "offset", "length", "dict_hash").mapInArrow(run, schema)


def read_dictionary(spark, path: str, name: str | None = None) -> tuple[bytes, int]:
    """(content, width of an id) of a store's dictionary."""
    row = spark.read.parquet(f"{path}/dictionary").where(F.lit(True) if name is None else F.col("dict_hash") == name).first()
    if row is None:
        raise ValueError(f"the store has no dictionary {name}")
    return bytes(row["content"]), row["id_bytes"]


def store(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", vocab: str = bpe.VOCAB) -> None:
    """Tokenise, train and write the store of all documents to an empty folder."""
    raw = staged(serialise(docs, id_col, text_col, vocab), "tokens")
    content = merge_partials(raw.where("partial is not null"))
    write_packs(raw.where("partial is null"), content, id_dtype(len(bpe.encoder(vocab).vocab)).itemsize, path, id_col)
    discard(raw)


def token_store(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", vocab: str = bpe.VOCAB, path: str | None = None):
    """(frames, dictionary): one row per document, read back from the store's packs; see read_frames()."""
    path = path or scratch_path(docs.sparkSession, "store")
    store(docs, path, id_col, text_col, vocab)
    return read_frames(docs.sparkSession, path), read_dictionary(docs.sparkSession, path)[0]


def read_tokens(frames: DataFrame, content: bytes, id_col: str = "doc_id", id_bytes: int = 2) -> DataFrame:
    """(id, token_ids) of frames; a frame made with another dictionary is an error, a null frame gives null."""
    name, kind = dictionary_hash(content), np.dtype(f"<u{id_bytes}")
    schema = T.StructType([T.StructField(id_col, frames.schema[id_col].dataType), T.StructField("token_ids", T.ArrayType(T.IntegerType()))])

    def run(batches):
        _, dec = _codec(content)
        for batch in batches:
            if set(batch.column(2).to_pylist()) - {name}:
                raise ValueError("a frame was compressed with another dictionary")
            ids = [None if f is None else np.frombuffer(dec.decompress(f), dtype=kind).astype(np.int32) for f in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(ids, pa.list_(pa.int32()))], names=[id_col, "token_ids"])

    return frames.select(id_col, "frame", "dict_hash").mapInArrow(run, schema)


def read_document(spark, path: str, doc_id, id_col: str = "doc_id") -> list[int] | None:
    """Token ids of one document: the index row is found by a pushed-down filter, then one read of its bytes in the pack."""
    row = read_index(spark, path).where(F.col(id_col) == doc_id).select("pack", "offset", "length", "dict_hash").first()
    if row is None or row["offset"] is None:
        return None
    content, id_bytes = read_dictionary(spark, path, row["dict_hash"])
    system, folder = _fs(f"{path}/packs")
    with system.open_input_file(f"{folder}/{pack_name(row['pack'])}") as f:
        frame = f.read_at(row["length"], row["offset"])
    return np.frombuffer(_codec(content)[1].decompress(frame), dtype=f"<u{id_bytes}").tolist()
