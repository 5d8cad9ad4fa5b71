"""Token ids as flat unsigned integers with 64-bit document offsets, in files that can be memory-mapped.

A folder holds for each part k, in ascending order of ids of documents:
  part-k.bin  the ids of its documents one after the other, little-endian, 16 or 32 bits
  part-k.idx  int64: number of documents n, n document ids, n + 1 offsets into the ids of this part
and manifest.json, with the type of the ids, and for each part the number of documents and ids before it. These bases are
prefix sums of the parts' counts, the only thing that comes to the driver: one short row for each part.
"""

from __future__ import annotations

import json
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyarrow import fs
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridjoin.llm.common import keyed_texts
from gridjoin.llm.tokens import open_tokenizer

#: Stands for a null document id in the index.
NO_ID = -(1 << 63)


def _store(path: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(path)


def write_token_files(df: DataFrame, path: str, tokenizer: str, end_id: int | None = 2, id_col: str = "doc_id", text_col: str = "text") -> dict:
    """Writes the ids of every text, end_id after each, to the new folder `path` and returns its manifest.

    path must be in storage that all machines share (a local path, or what pyarrow can open). One range exchange
    brings texts into the order of their integer ids (null first; equal ids by text); each task streams its
    texts to files of its own, under a temporary name until complete, so that a repeated task replaces them as a whole.
    A null or empty text gives its end id alone; an empty table gives a manifest without parts.
    """
    store, top = _store(path)
    store.create_dir(top, recursive=True)
    docs = keyed_texts(df, id_col, text_col).withColumn("doc_id", F.col("doc_id").cast("bigint"))
    ordered = docs.repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text")

    def work(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, (own, folder) = open_tokenizer(tokenizer), _store(path)
        end = b"" if end_id is None else np.array([end_id], encoder.dtype).tobytes()
        part = TaskContext.get().partitionId()
        names = [f"{folder}/part-{part:06d}.{kind}" for kind in ("bin", "idx")]
        temporary = [f"{n}.{uuid.uuid4().hex}" for n in names]
        keys, sizes, flat = [], [], None
        for batch in it:
            if not batch.num_rows:
                continue
            flat = flat or own.open_output_stream(temporary[0])
            keys.append(batch.column(0).fill_null(NO_ID).to_numpy())
            for ids in encoder.encode(batch.column(1).to_pylist()):
                flat.write(ids)
                flat.write(end)
                sizes.append((len(ids) + len(end)) // encoder.dtype.itemsize)
        if flat is None:
            return
        flat.close()
        with own.open_output_stream(temporary[1]) as out:
            out.write(np.concatenate([[len(sizes)], *keys, [0], np.cumsum(sizes)]).astype("<i8").tobytes())
        for a, b in zip(temporary, names):
            own.move(a, b)
        yield pa.RecordBatch.from_pydict({"part": pa.array([part], pa.int32()), "docs": [len(sizes)], "tokens": [sum(sizes)], "dtype": [encoder.dtype.str]})

    rows = sorted(ordered.mapInArrow(work, "part int, docs bigint, tokens bigint, dtype string").collect())
    parts, docs_before, tokens_before = [], 0, 0
    for r in rows:
        parts.append({"part": r.part, "docs": r.docs, "tokens": r.tokens, "first_doc": docs_before, "first_token": tokens_before})
        docs_before, tokens_before = docs_before + r.docs, tokens_before + r.tokens
    manifest = {"dtype": rows[0].dtype if rows else "<u2", "docs": docs_before, "tokens": tokens_before, "parts": parts}
    with store.open_output_stream(f"{top}/manifest.json") as out:
        out.write(json.dumps(manifest).encode())
    return manifest


def read_manifest(path: str) -> dict:
    store, top = _store(path)
    with store.open_input_stream(f"{top}/manifest.json") as f:
        return json.loads(f.read())


def _mapped(path: str, dtype: str) -> np.ndarray:
    store, name = _store(path)
    if isinstance(store, fs.LocalFileSystem):
        return np.memmap(name, dtype, "r") if store.get_file_info(name).size else np.empty(0, dtype)
    with store.open_input_stream(name) as f:
        return np.frombuffer(f.read(), dtype)


def _scan(spark: SparkSession, path: str, last: str, last_type: pa.DataType, of) -> DataFrame:
    manifest = read_manifest(path)
    dtype, ddl = manifest["dtype"], f"doc_id bigint, start bigint, n_tokens bigint, {last}"
    name = last.split()[0]
    if not manifest["parts"]:
        return spark.createDataFrame([], ddl)
    parts = spark.createDataFrame([(p["part"], p["first_token"]) for p in manifest["parts"]], "part int, first_token bigint")

    def work(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            for part, base in zip(*(c.to_pylist() for c in batch.columns)):
                index = _mapped(f"{path}/part-{part:06d}.idx", "<i8")
                n = int(index[0])
                keys, offsets = index[1 : n + 1], index[n + 1 :]
                flat = _mapped(f"{path}/part-{part:06d}.bin", dtype)
                for a in range(0, n, 2000):
                    b = min(n, a + 2000)
                    ids = flat[offsets[a] : offsets[b]].astype("<u4")
                    at = offsets[a : b + 1] - offsets[a]
                    key = pa.array(np.array(keys[a:b]), mask=np.array(keys[a:b]) == NO_ID)
                    yield pa.RecordBatch.from_arrays([key, pa.array(base + offsets[a:b]), pa.array(np.diff(at)), pa.array(of(ids, at), last_type)], ["doc_id", "start", "n_tokens", name])

    return parts.repartition(len(manifest["parts"]), "part").mapInArrow(work, ddl)


def read_token_files(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, start, n_tokens, ids): every document of the folder; start counts the ids of all documents before it."""
    return _scan(spark, path, "ids array<bigint>", pa.list_(pa.int64()), lambda ids, at: [ids[x:y] for x, y in zip(at, at[1:])])


def token_digests(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32), the last of the ids as 32-bit little-endian integers."""
    return _scan(spark, path, "ids_crc32 bigint", pa.int64(), lambda ids, at: [zlib.crc32(ids[x:y]) for x, y in zip(at, at[1:])])
