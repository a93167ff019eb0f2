"""Compression of whole lists and decoding.

One shuffle deals postings by list and shard of 2^20 keys; a task then does all of
a shard: page sums, blocks, bounds, fits, residuals. The base codec keeps a row for
each segment, its residuals an array (which Parquet packs and plain expressions
decode) or bit-packed bytes. The residual-gap codec keeps a row for each block.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import exprs as X
from ..schemas import PACKED, RG_BLOCKS, SEGMENTS
from . import bitpack as B
from .partition import PageSums, cuts_for
from .plafit import FITTERS, NARROW, WIDE64, predict, predict_incremental
from .runs import map_groups


@dataclass(frozen=True)
class Options:
    codec: str = "lpc"  # lpc, lpc_rg
    fitter: str = "optimal"  # optimal, greedy, swing, spline
    partition: str = "greedy"  # none, fixed, greedy, dp; lists beyond a shard are split by shard first
    max_blocks: int = 2048
    page_size: int = 1024
    block_pages: int = 1  # of fixed blocks
    C: float = X.C_DEFAULT
    b_seg: int | None = None  # by default from fitter and key width
    scale: bool = True
    merge: bool = True
    eps: int | None = None  # a fixed bound skips the model
    residual_layout: str = "array"  # array, packed
    eps_policy: str = "model"  # model, rg: larger bounds while a sample of the block gets smaller
    key_bits: int = 32
    shard_keys: int = 1 << 20

    def segment_bits(self) -> int:
        if self.b_seg is not None:
            return self.b_seg
        return X.B_SEG["wide64"] if self.key_bits == 64 else X.B_SEG["spline" if self.fitter == "spline" else "narrow"]


def eps_of(var: float, o: Options) -> int:
    if var <= 0:
        return 0
    e = max(1, int(np.sqrt(var) * X.eps_factor(o.C, o.segment_bits())))
    return (1 << e.bit_length()) - 1 if o.scale else e


def _fit(keys: np.ndarray, start: int, eps: int, o: Options):
    lim = WIDE64 if o.key_bits == 64 else NARROW
    return FITTERS[o.fitter](keys, start, eps, lim), lim


def _residuals(keys: np.ndarray, start: int, rows) -> np.ndarray:
    if not rows:
        return np.empty(0, np.int64)
    c = np.array(rows, np.int64)
    s, n, dx, dy, x_lo, y_lo = c.T
    own = np.repeat(np.arange(len(c)), n)
    d = np.arange(start, start + len(keys)) - x_lo[own]
    if (int(np.abs(d).max()) + 1) * (int(dy.max()) + 1) >= 1 << 62:
        out = np.empty(len(keys), np.int64)
        for s, n, dx, dy, x_lo, y_lo in rows:
            out[s - start : s - start + n] = keys[s - start : s - start + n] - predict(np.arange(s, s + n), dx, dy, x_lo, y_lo)
        return out
    # predict() for all segments at once; a single key has dx = dy = 0.
    num = np.abs(d) * dy[own] + np.where(d != 0, dx[own] // 2, 0)
    return keys - (np.sign(d) * (num // np.maximum(dx, 1)[own]) + y_lo[own])


def _gap_values(r: np.ndarray, rows, start: int) -> np.ndarray:
    """Residual gaps of all segments of a block, zigzag."""
    d = B.residual_gaps(r)
    first = np.array([row[0] - start for row in rows])
    d[first] = r[first]
    return B.zigzag(d)


def gap_payload(r: np.ndarray, rows, start: int) -> tuple[bytes, int]:
    """Residual gaps of a block in patched frames."""
    return B.pfor_encode(_gap_values(r, rows, start))


def gap_bits(r: np.ndarray, rows, start: int) -> int:
    """Bits of that payload."""
    return B.pfor_size(_gap_values(r, rows, start))


def _rg_eps(keys: np.ndarray, eps: int, o: Options, pages: int = 4, made: dict | None = None) -> int:
    """The bound 2^k - 1 of fewest bits with residual gaps on pages spread over the block, the scaled bound or larger.

    `made` takes (segments, bits of the payload) of each bound tried where a page is the whole block.
    """
    if not eps:
        return eps
    size = min(o.page_size, len(keys))
    # One page in each equal part of the block, where in it a hash of its number says.
    room = np.linspace(0, len(keys) - size, min(pages, max(1, len(keys) // size)) + 1).astype(np.int64)
    draw = [(k * 0x9E3779B1 >> 7) % 1024 for k in range(1, len(room))]
    at = [int(a + (b - a) * x // 1024) for a, b, x in zip(room, room[1:], draw)]
    best, tried = None, eps
    span = int(keys[-1] - keys[0])
    while best is None or tried <= span:
        bits = segments = 0
        for a in at:
            page = keys[a : a + size]
            rows, _ = _fit(page, 0, tried, o)
            payload = gap_bits(_residuals(page, 0, rows), rows, 0)
            segments += len(rows)
            bits += len(rows) * o.segment_bits() + payload
            if made is not None and len(page) == len(keys):
                made[tried] = len(rows), payload
        if best is None or bits < best[0]:
            best = (bits, tried)
        if segments == len(at) or tried > 16 * best[1]:
            break  # with one segment a page a larger bound saves nothing more
        tried = 2 * tried + 1
    return best[1]


def plan_blocks(pos0: int, keys: np.ndarray, o: Options, made: dict | None = None) -> list[tuple[int, int, int]]:
    """(first index, end index, eps) of the blocks of one shard; `made` as in _rg_eps, of shards of one page."""
    n = len(keys)
    if o.eps is not None:
        return [(0, n, o.eps)]
    if n <= o.page_size:  # one page: no sums of pages, no cuts
        g = np.diff(keys).tolist()
        k, total = len(g), sum(g)
        var = (k * sum(x * x for x in g) - total * total) / (k * k) if k else 0.0
        eps = eps_of(var, o)
        return [(0, n, _rg_eps(keys, eps, o, made=made) if o.eps_policy == "rg" else eps)]
    gap = np.diff(keys, prepend=keys[:1])
    edge = np.arange(0, n, o.page_size)
    lead = gap[edge].copy()
    gap[edge] = 0
    sizes = np.diff(np.append(edge, n))
    wide = gap.max(initial=0) >= 1 << 24
    sq = [sum(int(g) ** 2 for g in gap[a : a + o.page_size]) for a in edge] if wide else np.add.reduceat(gap * gap, edge)
    p = PageSums(sizes, sizes - 1, np.add.reduceat(gap, edge), sq, lead, o.C, o.segment_bits())
    cuts = cuts_for(p, o.partition, o.max_blocks, o.block_pages)
    blocks: list[tuple[int, int, int]] = []
    for a, b in zip(cuts[:-1], cuts[1:]):
        var = float(p.stats(np.array([a]), np.array([b]))[1][0])
        lo, hi, eps = int(edge[a]), int(edge[b]) if b < len(edge) else n, eps_of(var, o)
        if o.merge and blocks and blocks[-1][2] == eps:
            blocks[-1] = (blocks[-1][0], hi, eps)
        else:
            blocks.append((lo, hi, eps))
    if o.eps_policy == "rg":
        blocks = [(a, b, _rg_eps(keys[a:b], e, o)) for a, b, e in blocks]
    return blocks


_SEG = pa.struct([("s", pa.int64()), ("n", pa.int32()), ("dx", pa.int64()), ("dy", pa.int64()), ("x_lo", pa.int64()), ("y_lo", pa.int64()), ("wide", pa.bool_())])


def _compress_group(o: Options):
    def run(group: pa.Table) -> pa.Table:
        name = group.column("list_id")[0]
        keys, pos0 = group.column("key").to_numpy(), group.column("pos")[0].as_py()
        shard = pos0 // o.shard_keys
        out: dict[str, list] = {c: [] for c in ("block_no", "seg_no", "s", "n", "dx", "dy", "x_lo", "y_lo", "eps", "first_key", "last_key", "wide")}
        residuals, blocks = [], []
        for no, (a, b, eps) in enumerate(plan_blocks(pos0, keys, o)):
            start = pos0 + a
            rows, lim = _fit(keys[a:b], start, eps, o)
            r = _residuals(keys[a:b], start, rows)
            no += shard << 12
            if o.codec == "lpc_rg":
                payload, bits = gap_payload(r, rows, start)
                segs = [dict(zip(("s", "n", "dx", "dy", "x_lo", "y_lo"), row), wide=False) for row in rows]
                blocks.append((no, start, b - a, eps, int(keys[a]), int(keys[b - 1]), segs, payload, bits))
                continue
            residuals.append(r)
            for row in rows:
                i = row[0] - pos0
                for c, v in zip(("s", "n", "dx", "dy", "x_lo", "y_lo"), row):
                    out[c].append(v)
                out["block_no"].append(no)
                out["seg_no"].append(len(out["seg_no"]) + (shard << 21))
                out["eps"].append(eps)
                out["first_key"].append(int(keys[i]))
                out["last_key"].append(int(keys[i + row[1] - 1]))
                out["wide"].append(row[2] >= NARROW.dx or row[3] >= NARROW.dy or o.key_bits == 64)
        if o.codec == "lpc_rg":
            c = list(zip(*blocks))
            types = [pa.int32(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.list_(_SEG), pa.binary(), pa.int64()]
            return pa.table([pa.repeat(name, len(blocks)), *[pa.array(x, t) for x, t in zip(c, types)]], names=["list_id", "block_no", "s", "n", "eps", "first_key", "last_key", "segments", "payload", "payload_bits"])
        types = {"block_no": pa.int32(), "seg_no": pa.int32(), "n": pa.int32(), "wide": pa.bool_()}
        cols = {c: pa.array(v, types.get(c, pa.int64())) for c, v in out.items()}
        r = np.concatenate(residuals)
        off = np.zeros(len(out["n"]) + 1, np.int64)
        np.cumsum(out["n"], out=off[1:])
        if o.residual_layout == "packed":
            last = pa.array([B.pack_residuals(r[off[i] : off[i + 1]], out["eps"][i]) for i in range(len(out["n"]))], pa.binary())
        else:
            last = pa.ListArray.from_arrays(pa.array(off, pa.int32()), pa.array(r))
        return pa.table([pa.repeat(name, len(out["n"])), *cols.values(), last], names=["list_id", *cols, "residuals"])

    return run


def compress(postings: DataFrame, o: Options = Options(), **options) -> DataFrame:
    """Compressed lists: segments (lpc) or blocks (lpc_rg); see schemas. An empty list has no rows."""
    if options:
        o = Options(**{**o.__dict__, **options})
    schema = RG_BLOCKS if o.codec == "lpc_rg" else PACKED if o.residual_layout == "packed" else SEGMENTS
    p = postings.select("list_id", "pos", "key", F.floor(F.col("pos") / o.shard_keys).alias("shard"))
    return map_groups(p, ["list_id", "shard"], "pos", _compress_group(o), schema)


def size_bits(compressed: DataFrame, o: Options = Options()) -> DataFrame:
    """(list_id, n, blocks, segments, bits) of logical bits: descriptors, residuals, block headers."""
    seg = o.segment_bits()
    if "payload_bits" in compressed.columns:
        return compressed.groupBy("list_id").agg(F.sum("n").alias("n"), F.count("*").alias("blocks"), F.sum(F.size("segments")).alias("segments"), F.sum(F.size("segments") * seg + F.col("payload_bits") + X.BLOCK_HEADER_BITS).cast("long").alias("bits"))
    each = F.col("n") * X.residual_bits("eps") + seg
    return compressed.groupBy("list_id").agg(F.sum("n").alias("n"), F.count_distinct("block_no").alias("blocks"), F.count("*").alias("segments"), (F.sum(each) + F.count_distinct("block_no") * X.BLOCK_HEADER_BITS).cast("long").alias("bits"))


#: What a shard takes: (keys, first position) -> (blocks, segments, bits).
Way = Callable[[np.ndarray, int], tuple[int, int, int]]


def way(o: Options) -> Way:
    """Blocks, segments and logical bits of a shard as compress() would make it."""

    def run(keys: np.ndarray, pos0: int) -> tuple[int, int, int]:
        made: dict[int, tuple[int, int]] = {}
        blocks, segments, bits = plan_blocks(pos0, keys, o, made), 0, 0
        for a, b, eps in blocks:
            if o.codec == "lpc_rg" and eps in made:
                segments, bits = segments + made[eps][0], bits + made[eps][1]
                continue
            rows, _ = _fit(keys[a:b], pos0 + a, eps, o)
            segments += len(rows)
            if o.codec == "lpc_rg":
                bits += gap_bits(_residuals(keys[a:b], pos0 + a, rows), rows, pos0 + a)
            else:
                bits += (b - a) * (eps.bit_length() + 1 if eps else 0)
        return len(blocks), segments, bits + segments * o.segment_bits() + len(blocks) * X.BLOCK_HEADER_BITS

    return run


def sizes(postings: DataFrame, ways: list[Way], shard_bits: int = 20, groups: int = 64) -> DataFrame:
    """(list_id, way, n, blocks, segments, bits): sizes of whole lists in every way, way being its place in `ways`.

    One shuffle takes all ways, and neither segments nor residuals leave Python. Where
    the lists make few shards, postings are dealt once for each part of the ways.
    """

    def run(group: pa.Table) -> pa.Table:
        keys, pos0 = group.column("key").to_numpy(), group.column("pos")[0].as_py()
        own = list(range(group.column("part")[0].as_py(), len(ways), parts))
        made = list(zip(*[ways[i](keys, pos0) for i in own]))
        cols = [own, [len(keys)] * len(own), *made]
        return pa.table([pa.repeat(group.column("list_id")[0], len(own)), *[pa.array(x, pa.int64()) for x in cols]], names=["list_id", "way", "n", "blocks", "segments", "bits"])

    shards = postings.where(F.col("pos") % (1 << shard_bits) == 0).count()
    parts = min(len(ways), -(-groups // max(shards, 1)))
    p = postings.select("list_id", "pos", "key", F.shiftright("pos", shard_bits).alias("shard"), F.explode(F.array(*map(F.lit, range(parts)))).alias("part"))
    s = map_groups(p, ["list_id", "shard", "part"], "pos", run, "list_id string, way long, n long, blocks long, segments long, bits long")
    return s.groupBy("list_id", "way").agg(*[F.sum(c).alias(c) for c in ("n", "blocks", "segments", "bits")])


def _value(i: Column) -> Column:
    return X.predict(i, "dx", "dy", "x_lo", "y_lo")


def decode(compressed: DataFrame, impl: str = "expr") -> DataFrame:
    """(list_id, pos, key). expr: plain expressions over the array layout, one stage without shuffle.

    lanes: whole arrays with the incremental numerator in Arrow batches; scalar: a Python
    loop for each key, the unvectorised baseline. Packed layouts and lpc_rg decode by lanes.
    """
    if "payload_bits" in compressed.columns:
        return compressed.select("list_id", "s", "n", "segments", "payload").mapInArrow(_decode_rg, "list_id string, pos long, key long")
    packed = dict(compressed.dtypes)["residuals"] == "binary"
    if impl == "expr" and not packed:
        x = compressed.select("list_id", "s", "dx", "dy", "x_lo", "y_lo", F.posexplode("residuals").alias("i", "r"))
        return x.select("list_id", (F.col("s") + F.col("i")).alias("pos"), (_value(F.col("s") + F.col("i")) + F.col("r")).alias("key"))
    cols = ["list_id", "s", "n", "dx", "dy", "x_lo", "y_lo", "eps", "residuals"]
    return compressed.select(*cols).mapInArrow(_decode_lanes(packed, impl == "scalar"), "list_id string, pos long, key long")


def _decode_lanes(packed: bool, scalar: bool):
    def run(batches):
        for b in batches:
            cols = [b.column(i).to_pylist() if i else b.column(0) for i in range(8)]
            names, pos, key, at = [], [], [], []
            for k in range(b.num_rows):
                s, n, dx, dy, x_lo, y_lo, eps = (c[k] for c in cols[1:])
                r = B.unpack_residuals(b.column(8)[k].as_py(), n, eps) if packed else b.column(8)[k].values.to_numpy()
                i = np.arange(s, s + n)
                if scalar:
                    v = np.array([int(predict(i[j : j + 1], dx, dy, x_lo, y_lo)[0]) + int(r[j]) for j in range(n)], np.int64)
                elif dy * (n + 1) < 1 << 61:
                    v = predict_incremental(i, dx, dy, x_lo, y_lo) + r
                else:
                    v = predict(i, dx, dy, x_lo, y_lo) + r
                at.append(n)
                pos.append(i)
                key.append(v)
            if at:
                names = cols[0].take(pa.array(np.repeat(np.arange(b.num_rows), at)))
                yield pa.RecordBatch.from_arrays([names, pa.array(np.concatenate(pos)), pa.array(np.concatenate(key))], names=["list_id", "pos", "key"])

    return run


def _decode_rg(batches):
    for b in batches:
        for k in range(b.num_rows):
            start, n = b.column(1)[k].as_py(), b.column(2)[k].as_py()
            d = B.unzigzag(B.pfor_decode(b.column(4)[k].as_py(), n))
            key = np.empty(n, np.int64)
            for g in b.column(3)[k].as_py():
                a = g["s"] - start
                r = np.cumsum(d[a : a + g["n"]])
                key[a : a + g["n"]] = predict(np.arange(g["s"], g["s"] + g["n"]), g["dx"], g["dy"], g["x_lo"], g["y_lo"]) + r
            yield pa.RecordBatch.from_arrays([pa.repeat(b.column(0)[k], n), pa.array(np.arange(start, start + n)), pa.array(key)], names=["list_id", "pos", "key"])


def to_segments(blocks: DataFrame) -> DataFrame:
    """Segments in array layout of residual-gap blocks, so that every list operator runs on them."""

    def run(batches):
        for b in batches:
            cols = {c: b.column(b.schema.get_field_index(c)) for c in b.schema.names}
            for k in range(b.num_rows):
                start, n, eps = cols["s"][k].as_py(), cols["n"][k].as_py(), cols["eps"][k].as_py()
                d = B.unzigzag(B.pfor_decode(cols["payload"][k].as_py(), n))
                segs = cols["segments"][k].as_py()
                rs = [np.cumsum(d[g["s"] - start : g["s"] - start + g["n"]]) for g in segs]
                ends = [(int(predict(np.array([p]), g["dx"], g["dy"], g["x_lo"], g["y_lo"])[0]) + int(r[j])) for g, r in zip(segs, rs) for p, j in ((g["s"], 0), (g["s"] + g["n"] - 1, -1))]
                m = len(segs)
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.repeat(cols["list_id"][k], m), pa.array([cols["block_no"][k].as_py()] * m, pa.int32()), pa.array(range(m), pa.int32()), pa.array([g["s"] for g in segs]), pa.array([g["n"] for g in segs], pa.int32()),
                        *[pa.array([g[c] for g in segs]) for c in ("dx", "dy", "x_lo", "y_lo")], pa.array([eps] * m), pa.array(ends[::2]), pa.array(ends[1::2]), pa.array([g["wide"] for g in segs]), pa.array(rs, pa.list_(pa.int64())),
                    ],
                    names=[x.split()[0] for x in SEGMENTS.split(", ")],
                )

    return blocks.mapInArrow(run, SEGMENTS)


def residual_profile(segments: DataFrame) -> DataFrame:
    """Share of residual bits in the total, and share of residual gaps within 5 and 10 % of the range [-2 eps, 2 eps]."""
    s = segments.where("eps > 0")
    share = s.agg(F.sum(F.col("n") * X.residual_bits("eps")).alias("r"), F.count("*").alias("k")).select((F.col("r") / (F.col("r") + F.col("k") * X.B_SEG["narrow"])).alias("residual_share"))
    gap = s.select("eps", F.explode(F.slice(F.zip_with("residuals", F.concat(F.array(F.lit(0).cast("long")), F.slice("residuals", 1, F.size("residuals") - 1)), lambda a, b: a - b), F.lit(2), F.greatest(F.size("residuals") - 1, F.lit(0)))).alias("d"))
    rel = F.abs("d") / (4 * F.col("eps"))
    near = gap.agg(F.avg((rel <= 0.05).cast("double")).alias("within_5"), F.avg((rel <= 0.10).cast("double")).alias("within_10"))
    return share.crossJoin(F.broadcast(near))


