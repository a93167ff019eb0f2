"""Near-duplicate embeddings by randomised-rotation binary codes.

A unit vector is rotated by stacked random rotations into a longer space and kept
as its signs, with one correction factor: the inner product of the rotated vector
and its code. From code, factor and another vector follows an unbiased estimate of
the inner product and a confidence bound. That other vector is kept in four bits a
component, rounded by chance so that the estimate stays unbiased. Codes and factors
are written once; the signs, cut into tables of k bits, propose pairs by equality,
and the bound decides from codes alone which vectors have a partner to be recomputed
with. Only their raw vectors are read again, in double precision, and only they link.
"""

from __future__ import annotations

from dataclasses import dataclass
from math import acos, ceil, log, log2, pi

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored
from .components import components
from .textvec import GRAM, U, mix


@dataclass(frozen=True)
class VectorConfig:
    cosine: float = 0.93
    miss: float = 0.002  # chance that no table proposes a pair at the threshold
    bound: float = 4.0  # standard deviations of the estimate's confidence bound
    block: int = 1024  # most vectors of one side of a block pair
    seed: int = 20


def tables_for(n: int, cfg: VectorConfig) -> tuple[int, int]:
    """Bits of a table and number of tables for n vectors: longer tables keep chance meetings per vector constant."""
    k = min(30, max(8, ceil(log2(max(n, 2))) - 2))
    together = (1 - acos(cfg.cosine) / pi) ** k
    return k, ceil(log(cfg.miss) / log(1 - together))


def rotations(dim: int, bits: int, seed: int) -> np.ndarray:
    """dim x M matrix of stacked rotations, scaled so that lengths are kept; M >= bits."""
    rng = np.random.default_rng([seed, dim])
    parts = []
    while sum(p.shape[1] for p in parts) < bits:
        q, r = np.linalg.qr(rng.standard_normal((dim, dim)))
        parts.append(q * np.sign(np.diag(r)))
    return np.concatenate(parts, 1) / np.sqrt(len(parts))


def encode(unit: np.ndarray, turn: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rotated vectors, their signs (+1/-1), and the correction factors."""
    turned = unit @ turn
    signs = np.where(turned >= 0, 1.0, -1.0)
    return turned, signs, (turned * signs).sum(1) / np.sqrt(turn.shape[1])


def estimate(signs: np.ndarray, factor: np.ndarray, turned: np.ndarray, sds: float) -> tuple[np.ndarray, np.ndarray]:
    """Unbiased inner products of coded vectors (rows) with rotated vectors (columns), and the half width of their bound."""
    m = signs.shape[1]
    value = (signs.astype(np.float32) @ turned.astype(np.float32).T) / (np.sqrt(m) * factor)[:, None]
    width = sds * np.sqrt(np.maximum(1 - factor**2, 0)) / (factor * np.sqrt(max(m - 1, 1)))
    return value, width[:, None] + 1e-5


def table_keys(signs: np.ndarray, k: int, tables: int) -> np.ndarray:
    """n x tables integers of k sign bits each."""
    bits = (signs[:, : k * tables] > 0).reshape(len(signs), tables, k)
    return bits @ (1 << np.arange(k, dtype=np.int64))


def _vectors(column: pa.Array) -> list[np.ndarray | None]:
    """Double arrays of the usable vectors; None for null, empty or zero ones and those with null or non-finite components."""
    out = []
    for v in column:
        x = None
        if v.is_valid and len(v) and not v.values.null_count:
            x = np.asarray(v.values).astype(np.float64)
            if not np.isfinite(x).all() or not x.any():
                x = None
        out.append(x)
    return out


def _unit(x: np.ndarray) -> np.ndarray:
    x = x / np.abs(x).max()
    return x / np.linalg.norm(x)


def _prepare(batches):
    schema = pa.schema([("vec_id", pa.int64()), ("label", pa.int64()), ("raw", pa.binary())])
    for b in batches:
        raw = [None if x is None else (x + 0.0).tobytes() for x in _vectors(b.column(1))]
        yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array(raw, pa.binary())], schema=schema)


def pack_codes(signs: np.ndarray, x: np.ndarray, reps: np.ndarray) -> tuple[list[bytes], np.ndarray]:
    """Bytes of signs and four-bit components of unit vectors, and the steps of the latter.

    A component is rounded up with the chance of its remainder; the draw is a hash of id and place.
    """
    step = 2 * np.abs(x).max(axis=1, keepdims=True) / 15
    draw = (mix(reps.view(U)[:, None] * GRAM[0] + np.arange(x.shape[1], dtype=U) * GRAM[1]) >> U(11)).astype(np.float64) / (1 << 53)
    level = np.clip(np.floor(x / step + 7.5 + draw), 0, 15).astype(np.uint8)
    if x.shape[1] % 2:
        level = np.pad(level, ((0, 0), (0, 1)))
    rows = np.concatenate([np.packbits(signs > 0, axis=1), level[:, ::2] << 4 | level[:, 1::2]], axis=1)
    return [r.tobytes() for r in rows], step[:, 0]


def unpack_codes(codes: list[bytes], step: np.ndarray, bits: int, dim: int) -> tuple[np.ndarray, np.ndarray]:
    """Signs (+1/-1) and approximate unit vectors."""
    raw = np.frombuffer(b"".join(codes), np.uint8).reshape(len(codes), -1)
    cut = -(-bits // 8)
    signs = np.unpackbits(raw[:, :cut], axis=1, count=bits).astype(np.float32) * 2 - 1
    low = raw[:, cut:]
    level = np.stack([low >> 4, low & 15], axis=2).reshape(len(codes), -1)[:, :dim]
    return signs, (level - np.float32(7.5)) * step[:, None].astype(np.float32)


def _code(k: int, tables: int, cfg: VectorConfig):
    """(rep, n, label, raw) -> (rep, n, label, dim, code, factor, step)."""
    schema = pa.schema([("rep", pa.int64()), ("n", pa.int64()), ("label", pa.int64()), ("dim", pa.int32()), ("code", pa.binary()), ("factor", pa.float64()), ("step", pa.float64())])

    def run(batches):
        turns: dict[int, np.ndarray] = {}
        for b in batches:
            for lo in range(0, b.num_rows, 1000):
                part = b.slice(lo, 1000)
                xs = [np.frombuffer(x, np.float64) for x in part.column(3).to_pylist()]
                dims = np.array([len(x) for x in xs])
                for d in np.unique(dims):
                    at = np.flatnonzero(dims == d)
                    if d not in turns:
                        turns[d] = rotations(int(d), k * tables, cfg.seed)
                    x = np.stack([_unit(xs[i]) for i in at])
                    _, signs, factor = encode(x, turns[d])
                    code, step = pack_codes(signs, x, part.column(0).to_numpy()[at].astype(np.int64))
                    own = part.take(pa.array(at))
                    yield pa.RecordBatch.from_arrays([*own.columns[:3], pa.array([d] * len(at), pa.int32()), pa.array(code, pa.binary()), pa.array(factor), pa.array(step)], schema=schema)

    return run


def _propose(k: int, tables: int):
    """(rep, label, dim, code) -> a row for each table: (rep, bucket, tab)."""
    schema = pa.schema([("rep", pa.int64()), ("bucket", pa.int64()), ("tab", pa.int32())])
    no = np.arange(tables, dtype=U)

    def run(batches):
        for b in batches:
            for lo in range(0, b.num_rows, 1000):
                part = b.slice(lo, 1000)
                head = -(-k * tables // 8)
                raw = np.frombuffer(b"".join(c[:head] for c in part.column(3).to_pylist()), np.uint8).reshape(-1, head)
                keys = table_keys(np.unpackbits(raw, axis=1, count=k * tables), k, tables).astype(U)
                label, dim = (part.column(c).to_numpy().astype(np.int64).view(U)[:, None] for c in (1, 2))
                bucket = mix(keys * GRAM[0] + no * GRAM[1] + label * GRAM[2] + dim * U(0x10001))
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(part.column(0).to_numpy(), tables)), pa.array(bucket.view(np.int64).ravel()), pa.array(np.tile(np.arange(tables, dtype=np.int32), part.num_rows))], schema=schema)

    return run


def _candidates(g: pa.Table, dim: int, k: int, tables: int, turn: np.ndarray, cfg: VectorConfig):
    """Pairs (i, j) of rows of a table sorted by block pair that the bound does not rule out, from codes alone.

    Pairs of all block pairs are taken together, by their distance in the sort order. A
    pair counts in the first table that proposes it, so none counts twice.
    """
    bucket, b0, b1, rep, label, tab, side, factor, step = (g.column(c).to_numpy() for c in ("bucket", "b0", "b1", "rep", "label", "tab", "b", "factor", "step"))
    bits = turn.shape[1]
    signs, x = unpack_codes(g.column("code").to_pylist(), step, bits, dim)
    keys = table_keys(signs, k, tables)
    shown = (signs @ turn.T.astype(np.float32)) / (np.sqrt(bits) * factor)[:, None].astype(np.float32)
    own = (1 - np.minimum(factor, 1) ** 2) / (factor**2 * max(bits - 1, 1))
    run = np.cumsum(np.append(True, (bucket[1:] != bucket[:-1]) | (b0[1:] != b0[:-1]) | (b1[1:] != b1[:-1])))
    cross = b0 != b1
    for d in range(1, len(rep)):
        every = np.flatnonzero(run[d:] == run[:-d])
        if not len(every):
            return
        for i in np.array_split(every, -(-len(every) // 20_000)):
            j = i + d
            ok = (label[i] == label[j]) & (rep[i] != rep[j]) & (~cross[i] | (side[i] != side[j])) & (keys[i, tab[i]] == keys[j, tab[i]])
            i, j = i[ok], j[ok]
            # From i's code and factor and j's four-bit components; the variance of both roundings bounds the estimate.
            width = cfg.bound * np.sqrt(own[i] + (step[j] / (2 * factor[i])) ** 2) + 1e-5
            near = np.einsum("ij,ij->i", shown[i], x[j]) + width >= cfg.cosine
            i, j = i[near], j[near]
            earlier = ((keys[i] == keys[j]) & (np.arange(tables) < tab[i][:, None])).any(axis=1)
            if not earlier.all():
                yield i[~earlier], j[~earlier]


def _whole_block_pairs(batches, least: int = 8_000):
    """Tables of whole block pairs by dimension, some thousand rows at once."""
    held = None

    def by_dim(t):
        size = t.column("dim").to_numpy()
        for d in np.unique(size):
            yield int(d), t.filter(pa.array(size == d)).combine_chunks()

    for b in batches:
        t = pa.Table.from_batches([b])
        held = t if held is None else pa.concat_tables([held, t])
        if held.num_rows < least:
            continue
        # The last block pair may go on in the next batch.
        last = [held.column(c)[held.num_rows - 1] for c in ("bucket", "b0", "b1")]
        same = np.logical_and.reduce([held.column(c).to_numpy() == v.as_py() for c, v in zip(("bucket", "b0", "b1"), last)])
        cut = held.num_rows - int(same[::-1].argmin() if not same.all() else held.num_rows)
        if cut:
            yield from by_dim(held.slice(0, cut))
            held = held.slice(cut)
    if held is not None and held.num_rows:
        yield from by_dim(held)


def _undecided(k: int, tables: int, cfg: VectorConfig):
    """The rows that have a partner which the bound does not rule out."""
    turns: dict[int, np.ndarray] = {}

    def run(batches):
        for dim, g in _whole_block_pairs(batches):
            if dim not in turns:
                turns[dim] = rotations(dim, k * tables, cfg.seed)
            asked = np.zeros(g.num_rows, bool)
            for i, j in _candidates(g, dim, k, tables, turns[dim], cfg):
                asked[i] = asked[j] = True
            yield from g.filter(pa.array(asked)).to_batches()

    return run


def _links(k: int, tables: int, cfg: VectorConfig):
    """Undecided rows with their raw vectors, sorted by block pair -> (u, v) spanning links and (u, null, links) counts."""
    schema = pa.schema([("u", pa.int64()), ("v", pa.int64()), ("links", pa.int64())])
    turns: dict[int, np.ndarray] = {}

    def run(batches):
        for dim, g in _whole_block_pairs(batches, 4_000):
            if dim not in turns:
                turns[dim] = rotations(dim, k * tables, cfg.seed)
            rep, n = (g.column(c).to_numpy() for c in ("rep", "n"))
            x = np.frombuffer(b"".join(g.column("raw").to_pylist()), np.float64).reshape(-1, dim)
            x = x / np.abs(x).max(axis=1, keepdims=True)
            x /= np.linalg.norm(x, axis=1, keepdims=True)
            links, root = np.zeros(len(rep), np.int64), {}

            def find(a):
                while root.setdefault(a, a) != a:
                    root[a] = root[root[a]]
                    a = root[a]
                return a

            us, vs = [], []
            for i, j in _candidates(g, dim, k, tables, turns[dim], cfg):
                same = np.einsum("ij,ij->i", x[i], x[j]) >= cfg.cosine
                i, j = i[same], j[same]
                np.add.at(links, i, n[j])
                np.add.at(links, j, n[i])
                for a, b in zip(rep[i].tolist(), rep[j].tolist()):
                    ra, rb = find(a), find(b)
                    if ra != rb:
                        root[max(ra, rb)] = min(ra, rb)
                        us.append(a)
                        vs.append(b)
            at = np.flatnonzero(links)
            yield pa.RecordBatch.from_arrays([pa.array([*us, *rep[at].tolist()], pa.int64()), pa.array([*vs, *[None] * len(at)], pa.int64()), pa.array([*[0] * len(us), *links[at].tolist()], pa.int64())], schema=schema)

    return run


def near_vectors(vectors: DataFrame, cfg: VectorConfig = VectorConfig(), id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label") -> DataFrame:
    """One row per input row: vec_id, n_links, component_id, kept.

    Only vectors of equal, non-null label and equal dimension compare. Vectors that
    are null, empty or zero, or hold null or non-finite components, link with
    nothing, and so do rows without id or label; their component is their own id.
    Copies link with each other by counting, not by pairs. Rows that repeat an id
    and a vector count once as a partner. An empty table gives no rows.
    """
    v = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector_col).alias("x"), F.col(label_col).cast("long").alias("label"))
    v = v.mapInArrow(_prepare, "vec_id long, label long, raw binary")
    v = stored(v.withColumn("cls", F.when(F.col("raw").isNotNull() & F.col("label").isNotNull() & F.col("vec_id").isNotNull(), F.sha2(F.concat(F.col("label").cast("string").cast("binary"), F.lit(b":"), "raw"), 256))), "vectors")
    one = v.where("cls is not null").groupBy("cls", "vec_id").agg(F.any_value("label").alias("label"), F.any_value("raw").alias("raw"))
    reps = stored(one.groupBy("cls").agg(F.min("vec_id").alias("rep"), F.count("*").alias("n"), F.any_value("label").alias("label"), F.any_value("raw").alias("raw")), "classes")
    k, tables = tables_for(reps.count(), cfg)
    codes = stored(reps.select("rep", "n", "label", "raw").mapInArrow(_code(k, tables, cfg), "rep long, n long, label long, dim int, code binary, factor double, step double"), "codes")
    member = stored(codes.select("rep", "label", "dim", "code").mapInArrow(_propose(k, tables), "rep long, bucket long, tab int"), "buckets")
    shared = member.groupBy("bucket").agg(F.count("*").alias("m")).where("m > 1")
    block = member.join(shared, "bucket").withColumn("g", F.ceil(F.col("m") / cfg.block).cast("int")).withColumn("b", F.pmod(F.xxhash64("rep"), F.col("g")).cast("int"))
    block = block.withColumn("o", F.explode(F.sequence(F.lit(0), F.col("g") - 1))).select("bucket", "tab", F.least("b", "o").alias("b0"), F.greatest("b", "o").alias("b1"), "b", "rep")
    # Codes and factors travel with the buckets; raw vectors only with what the bound leaves open.
    pairs = block.join(codes, "rep").repartition("bucket", "b0", "b1").sortWithinPartitions("bucket", "b0", "b1", "rep")
    asked = stored(pairs.mapInArrow(_undecided(k, tables, cfg), pairs.schema), "undecided")
    pairs = asked.join(reps.select("rep", "raw"), "rep").repartition("bucket", "b0", "b1").sortWithinPartitions("bucket", "b0", "b1", "rep")
    found = pairs.mapInArrow(_links(k, tables, cfg), "u long, v long, links long")
    found = stored(found, "links")
    comp = components(found.where("v is not null").select("u", "v"))
    count = found.groupBy(F.col("u").alias("rep")).agg(F.sum("links").alias("links"))
    of = reps.select("cls", "rep", "n").join(count, "rep", "left").join(comp.select(F.col("node").alias("rep"), "component"), "rep", "left")
    of = of.select("cls", (F.col("n") - 1 + F.coalesce("links", F.lit(0))).alias("n_links"), F.coalesce("component", "rep").alias("c"))
    out = v.select("vec_id", "cls").join(of, "cls", "left")
    return out.select("vec_id", F.coalesce("n_links", F.lit(0).cast("long")).alias("n_links"), F.coalesce("c", "vec_id").alias("component_id")).withColumn("kept", F.col("vec_id").eqNullSafe(F.col("component_id")))
