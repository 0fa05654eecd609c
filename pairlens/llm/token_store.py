"""Token-id store: every document's ids as one zstandard frame, all frames sharing one trained dictionary.

Frames are stored one after another in blobs, with an index of (shard, offset, length) and the dictionary's SHA-256, so that one short document is read by one
seek and decoded alone. Blobs, dictionary and index lie below one folder that executors share: a mounted path, hdfs:// or an object store (s3://, s3a://, gs://), written through Arrow's file systems.

The dictionary (64 KB at most) is trained on serialised id arrays (little-endian, 2 or 4 bytes an id): of at most DICT_SAMPLE documents, those of the least id hashes, all parts of their texts are cut in
pieces of PIECE bytes, and DICT_PIECES of them, those of the least hashes, are taken. Nothing else is sampled. Where they are too few to train on, they are the dictionary as they are.

Rows are independent: null or empty texts have no tokens and get an empty frame; a very long text is one frame; repeated rows each get a frame; rows with a null id are stored too. An empty table
gives an empty store. Ids may be of any type; other columns are ignored, whatever their names.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe
from .shared import id_of, id_type, lean, shared_dir, storage

DICT_SAMPLE, DICT_PIECES, PIECE, DICT_BYTES, LEVEL = 2000, 4000, 2048, 64 << 10, 3
SCHEMA = "doc_id {id}, n_tokens BIGINT, id_bytes INT, shard STRING, byte_offset BIGINT, byte_length BIGINT, dict_hash STRING"
NAMES = [x.split()[0] for x in SCHEMA.split(", ")]


def train_dictionary(docs: DataFrame, tokenizer: str = bpe.TOKENIZER, id_col: str = "doc_id", text_col: str = "text") -> bytes:
    """The dictionary's bytes; b"" if there are no tokens. The same rows give the same dictionary in any layout."""
    texts = docs.select(id_of(docs, id_col).alias("id"), F.col(text_col).alias("text")).filter("id IS NOT NULL AND text IS NOT NULL")
    ids = texts.select("id").distinct().orderBy(F.xxhash64("id"), "id").limit(DICT_SAMPLE)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b, _, _, tokens, first in bpe.encode_column(batch.column(1), tokenizer):
                doc, data = [], []
                for d, (x, y) in enumerate(zip(first[:-1].tolist(), first[1:].tolist())):
                    whole = tokens[x:y].tobytes()
                    parts = [whole[k : k + PIECE] for k in range(0, len(whole), PIECE)]
                    doc += [a + d] * len(parts)
                    data += parts
                yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(doc, pa.int64())), pa.array(data, pa.binary())], ["id", "data"])

    pieces = texts.join(F.broadcast(ids), "id").mapInArrow(lean(run, "bpe"), f"id {id_type(docs, id_col)}, data BINARY")
    taken = pieces.select("data", F.xxhash64("id", "data").alias("h")).orderBy("h", "data").limit(DICT_PIECES).select("data").collect()
    samples = [bytes(r.data) for r in taken]
    if sum(map(len, samples)) >= 16 * 1024 and len(samples) >= 16:
        try:
            return zstandard.train_dictionary(min(DICT_BYTES, sum(map(len, samples)) // 8), samples, k=256, d=8).as_bytes()
        except zstandard.ZstdError:
            pass  # too alike to train on: used as they are
    return b"".join(samples)[-DICT_BYTES:]


def dictionary_hash(dictionary: bytes) -> str:
    return hashlib.sha256(dictionary).hexdigest()


def save_dictionary(dictionary: bytes, folder: str) -> str:
    """Write the dictionary under its hash, through a rename; returns its URI."""
    system, path = storage(folder)
    system.create_dir(path, recursive=True)
    name = f"{dictionary_hash(dictionary)}.zdict"
    with system.open_output_stream(f"{path}/{name}.new") as f:
        f.write(dictionary)
    system.move(f"{path}/{name}.new", f"{path}/{name}")
    return f"{folder}/{name}"


def _compression(dictionary: bytes) -> zstandard.ZstdCompressionDict | None:
    return zstandard.ZstdCompressionDict(dictionary) if dictionary else None


def _frames(dictionary: bytes, tokenizer: str, level: int, blobs: str):
    digest = dictionary_hash(dictionary)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        kind = _compression(dictionary)
        if kind:
            kind.precompute_compress(level)
        press = zstandard.ZstdCompressor(level=level, dict_data=kind) if kind else zstandard.ZstdCompressor(level=level)
        task = TaskContext.get()
        # of a task's attempts, the one that Spark commits has the index rows; blobs of others are named by no row
        shard = f"{task.partitionId():06d}-{task.taskAttemptId()}"
        at, width = 0, bpe.Bpe.load(tokenizer).width
        system, path = storage(blobs)
        with system.open_output_stream(f"{path}/{shard}.blob") as blob:
            for batch in batches:
                for a, b, _, _, tokens, first in bpe.encode_column(batch.column(1), tokenizer):
                    n = b - a
                    data = [press.compress(tokens[x:y].tobytes()) if y > x else b"" for x, y in zip(first[:-1].tolist(), first[1:].tolist())]
                    size = np.array([len(x) for x in data], np.int64)
                    offsets = at + np.cumsum(size) - size
                    at += int(size.sum())
                    blob.write(b"".join(data))
                    yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, n), pa.array(np.diff(first)), pa.array(np.full(n, width, np.int32)), pa.array([shard] * n), pa.array(offsets), pa.array(size), pa.array([digest] * n)], NAMES)

    return run


def write_store(docs: DataFrame, folder: str, tokenizer: str = bpe.TOKENIZER, level: int = LEVEL, id_col: str = "doc_id", text_col: str = "text") -> str:
    """Dictionary, blobs and index below ``folder``; a map without shuffle. A failed attempt leaves a blob that no index row names."""
    folder = folder.rstrip("/")
    dictionary = train_dictionary(docs, tokenizer, id_col, text_col)
    save_dictionary(dictionary, f"{folder}/dict")
    system, path = storage(f"{folder}/blobs")
    system.create_dir(path, recursive=True)
    rows = docs.select(id_of(docs, id_col).alias("doc_id"), F.col(text_col).alias("text"))
    rows.mapInArrow(lean(_frames(dictionary, tokenizer, level, f"{folder}/blobs"), "bpe"), SCHEMA.format(id=id_type(docs, id_col))).write.parquet(f"{folder}/index")
    return folder


def read_frames(spark: SparkSession, folder: str) -> DataFrame:
    """The index with each document's frame, read from the blobs: rows of a task lie together in a blob, so each batch is a few long reads."""
    index = spark.read.parquet(f"{folder}/index")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        system, path = storage(f"{folder}/blobs")
        for batch in batches:
            shards = batch.column(3).to_pylist()
            offsets, sizes = batch.column(4).to_numpy(), batch.column(5).to_numpy()
            cut = [0, *(k for k in range(1, len(shards)) if shards[k] != shards[k - 1]), len(shards)]
            for a, b in zip(cut, cut[1:]):
                if b == a:
                    continue
                low, high = int(offsets[a:b].min()), int((offsets[a:b] + sizes[a:b]).max())
                with system.open_input_file(f"{path}/{shards[a]}.blob") as f:
                    data = f.read_at(high - low, low) if high > low else b""
                frames = [data[x - low : x - low + n] for x, n in zip(offsets[a:b].tolist(), sizes[a:b].tolist())]
                yield pa.RecordBatch.from_arrays([*batch.slice(a, b - a).columns, pa.array(frames, pa.binary())], [*NAMES, "payload"])

    return index.select(*NAMES).mapInArrow(lean(run), ", ".join([*(f"{f.name} {f.dataType.simpleString()}" for f in index.select(*NAMES).schema), "payload BINARY"]))


def read_dictionary(folder: str, digest: str) -> bytes:
    system, path = storage(f"{folder}/dict")
    with system.open_input_file(f"{path}/{digest}.zdict") as f:
        dictionary = f.read()
    if dictionary_hash(dictionary) != digest:
        raise ValueError("the dictionary isn't the one that the frames were made with")
    return dictionary


def decode(frame: bytes, dictionary: bytes, id_bytes: int = 2) -> list[int]:
    """The ids of one frame."""
    if not frame:
        return []
    kind = _compression(dictionary)
    press = zstandard.ZstdDecompressor(dict_data=kind) if kind else zstandard.ZstdDecompressor()
    return np.frombuffer(press.decompress(frame), "<u2" if id_bytes == 2 else "<u4").tolist()


def read_document(spark: SparkSession, folder: str, doc_id) -> list[list[int]]:
    """Ids of the rows with that id: an index look-up (pushed down), then one seek a row."""
    out = []
    system, path = storage(f"{folder}/blobs")
    for r in spark.read.parquet(f"{folder}/index").filter(F.col("doc_id") == doc_id).collect():
        frame = b""
        if r.byte_length:
            with system.open_input_file(f"{path}/{r.shard}.blob") as f:
                frame = f.read_at(r.byte_length, r.byte_offset)
        out.append(decode(frame, read_dictionary(folder, r.dict_hash), r.id_bytes))
    return out


def token_ids(docs: DataFrame, tokenizer: str = bpe.TOKENIZER) -> DataFrame:
    """Write the store of the documents below the shared folder and give back its index with every frame."""
    return read_frames(docs.sparkSession, write_store(docs, shared_dir(docs.sparkSession), tokenizer))
