"""Packing along a Hilbert curve.

A document's ids are hashed into a sparse vector, projected to a few dimensions
by fixed random signs, and its place on the Hilbert curve of that space is its
sort key. Runs of seq_len ids of a long document make sequences of their own;
the rest of every document, under seq_len ids, is range-sorted by curve key and
laid end to end, so that a sequence holds neighbours on the curve and is full.
"""

from __future__ import annotations

from dataclasses import dataclass
from zlib import crc32

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import word_bpe
from .common import partitions, stored, tokenizer_path
from .textvec import U, mix


@dataclass(frozen=True)
class PackConfig:
    seq_len: int = 1024
    end_id: int = 0  # closes every document
    dims: int = 4
    bits: int = 12  # of each dimension
    buckets: int = 4096  # of the hashed vector
    tokenizer: str = "byte_bpe_50k.json"
    tokens_per_task: int = 4_000_000  # of the packing step


def projection(cfg: PackConfig, vocabulary: int = 1 << 16) -> np.ndarray:
    """Signs of each id in each dimension, by way of its bucket."""
    bucket = mix(np.arange(vocabulary, dtype=U)) % U(cfg.buckets)
    signs = mix(bucket[:, None] * U(cfg.dims) + np.arange(cfg.dims, dtype=U) + U(77))
    return np.where(signs & U(1), np.float32(1), np.float32(-1))


def hilbert_keys(cells: np.ndarray, bits: int) -> np.ndarray:
    """Index along the Hilbert curve of each row of integer coordinates.

    Coordinates are put into transposed form by exchanging and inverting low bits
    from the top bit down, then Gray-decoded, then their bits are interleaved.
    """
    x = cells.astype(np.int64).T.copy()
    d = len(x)
    bit = 1 << (bits - 1)
    while bit > 1:
        low = bit - 1
        for i in range(d):
            high = (x[i] & bit) != 0
            swap = np.where(high, 0, (x[0] ^ x[i]) & low)
            x[0] = np.where(high, x[0] ^ low, x[0] ^ swap)
            x[i] ^= swap
        bit >>= 1
    for i in range(1, d):
        x[i] ^= x[i - 1]
    flip = np.zeros_like(x[0])
    bit = 1 << (bits - 1)
    while bit > 1:
        flip = np.where(x[d - 1] & bit, flip ^ (bit - 1), flip)
        bit >>= 1
    x ^= flip
    out = np.zeros_like(x[0])
    for b in range(bits - 1, -1, -1):
        for i in range(d):
            out = (out << 1) | ((x[i] >> b) & 1)
    return out


def curve_keys(sums: np.ndarray, n: np.ndarray, cfg: PackConfig) -> np.ndarray:
    """Curve keys of projected vectors, scaled by the root of their size."""
    y = sums / np.sqrt(np.maximum(n, 1))[:, None]
    unit = 0.5 + np.arctan(y / 4) / np.pi
    cells = np.clip((unit * (1 << cfg.bits)).astype(np.int64), 0, (1 << cfg.bits) - 1)
    return hilbert_keys(cells, cfg.bits)


PIECES = pa.schema([(c, pa.int64()) for c in ("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "curve_key")])
_ENCODED = pa.schema([*PIECES, ("tail", pa.binary())])


def _crc(ids: np.ndarray) -> int:
    return crc32(ids.astype("<u4").tobytes())


def _encode(cfg: PackConfig, path: str):
    def run(batches):
        bpe = word_bpe(path)
        signs = projection(cfg)
        part = TaskContext.get().partitionId()
        made = 0
        for batch in batches:
            texts = batch.column(1)
            lo = 0
            while lo < batch.num_rows:
                rows: dict[str, list] = {c: [] for c in _ENCODED.names}
                sums, sizes, size = [], [], 0
                while lo < batch.num_rows and size < 400_000:
                    doc = batch.column(0)[lo].as_py()
                    raw = bpe.encode(texts[lo].as_py() or "")
                    lo += 1
                    ids = np.empty(len(raw) // 2 + 1, np.uint16)
                    ids[:-1] = np.frombuffer(raw, np.uint16)
                    ids[-1] = cfg.end_id
                    n = len(ids)
                    size += n
                    full = n // cfg.seq_len * cfg.seq_len
                    sums.append(signs[ids[:-1]].sum(axis=0))
                    sizes.append(n - 1)
                    starts = list(range(0, n, cfg.seq_len))
                    for s in starts:
                        whole = s < full
                        rows["doc_id"].append(doc)
                        rows["start"].append(s)
                        rows["length"].append(cfg.seq_len if whole else n - s)
                        rows["ids_crc32"].append(_crc(ids[s : s + cfg.seq_len]) if whole else 0)
                        rows["doc_tokens"].append(n)
                        # Full sequences of one document: numbers of this task, apart from those of the packing step.
                        rows["sequence_id"].append((1 << 62) + (part << 36) + made if whole else None)
                        rows["offset"].append(0)
                        rows["curve_key"].append(len(sums) - 1)
                        rows["tail"].append(None if whole else ids[s:].astype("<u2").tobytes())
                        made += whole
                keys = curve_keys(np.array(sums), np.array(sizes), cfg)
                rows["curve_key"] = keys[np.array(rows["curve_key"])]
                yield pa.RecordBatch.from_arrays([pa.array(rows[f.name], f.type) for f in _ENCODED], schema=_ENCODED)

    return run


def _pack(cfg: PackConfig):
    """Sorted tails -> pieces. The rows of a task fill sequences in turn."""

    def run(batches):
        part = TaskContext.get().partitionId()
        seq, fill = 0, 0
        for batch in batches:
            cols = {c: batch.column(batch.schema.get_field_index(c)).to_pylist() for c in ("doc_id", "start", "doc_tokens", "curve_key")}
            tails = batch.column(batch.schema.get_field_index("tail"))
            out: list[list] = [[] for _ in PIECES]
            for i in range(batch.num_rows):
                ids = np.frombuffer(tails[i].as_buffer(), "<u2")
                at = 0
                while at < len(ids):
                    take = min(len(ids) - at, cfg.seq_len - fill)
                    row = (cols["doc_id"][i], cols["start"][i] + at, take, _crc(ids[at : at + take]), cols["doc_tokens"][i], (part << 36) + seq, fill, cols["curve_key"][i])
                    for column, value in zip(out, row):
                        column.append(value)
                    at += take
                    fill += take
                    if fill == cfg.seq_len:
                        seq, fill = seq + 1, 0
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in out], schema=PIECES)

    return run


def _ddl(schema: pa.Schema) -> str:
    return ", ".join(f"{f.name} {'binary' if pa.types.is_binary(f.type) else 'long'}" for f in schema)


def pack(docs: DataFrame, cfg: PackConfig = PackConfig(), id_col: str = "doc_id", text_col: str = "text", tokenizer: str | None = None) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset, curve_key.

    Every row of docs is packed by itself, also rows that repeat an id; an id may
    be null. A null or empty text is the closing id alone. Only the last sequence
    of each packing task can be short. Rows that tie on curve, size and id stand in
    the order of a hash of their ids, whatever order they came in. An empty table gives no pieces; other
    columns are not read.
    """
    spark = docs.sparkSession
    path = tokenizer or tokenizer_path(cfg.tokenizer)
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    encoded = stored(docs.mapInArrow(_encode(cfg, path), _ddl(_ENCODED)), "encoded")
    tails = encoded.where("tail is not null").select("doc_id", "start", "doc_tokens", "curve_key", "tail")
    total = encoded.where("sequence_id is null").agg(F.sum("length")).first()[0] or 0
    tasks = max(1, min(-(-total // cfg.tokens_per_task), 100 * partitions(spark)))
    order = [F.col("curve_key"), F.xxhash64("doc_id"), F.col("doc_tokens"), F.col("doc_id"), F.xxhash64("tail")]
    packed = tails.repartitionByRange(int(tasks), *order).sortWithinPartitions(*order).mapInArrow(_pack(cfg), _ddl(PIECES))
    return encoded.where("tail is null").drop("tail").unionByName(packed)
