"""MinHash near-duplicates: universal hash minima, bands, exact confirmation, star components.

Plan
 1. One pass over the texts makes a row of fixed size per document: set size, a
    128-bit digest of the shingle set, band keys, and the signature.
 2. Documents of equal sets fold into a class (map-side combine), so groups of
    copies of any size cost one representative.
 3. Representatives that share a band are compared with the smallest member of
    the band first: at most one pair per representative, confirmed on full sets.
 4. Bands that still hold two labels are dealt in blocks of bounded size; inside
    a block pair every link across labels whose signature can reach the
    threshold is confirmed on full sets. Only spanning links leave a block.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from hashlib import blake2b

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored
from .components import components
from .textvec import GRAM, U, gram_hashes, lowered, mix, space_table, span_hashes, text_pieces, word_bounds


@dataclass(frozen=True)
class MinHashConfig:
    words: int = 5  # words of a shingle
    percent: int = 80  # least 100 * intersection / union
    bands: int = 24
    rows: int = 5
    block: int = 768  # most members of one side of a block pair


def shingle_sets(column: pa.Array, words: int) -> Iterator[tuple[int, np.ndarray]]:
    """Yield (row, sorted distinct shingle hashes) for each text of an Arrow column."""
    table = space_table()
    for lo, hi, data, off in text_pieces(column):
        data = lowered(data)
        starts, ends, at = word_bounds(data, off, table)
        h = span_hashes(data, starts, ends)
        grams = gram_hashes(h, words)
        for k in range(hi - lo):
            a, b = int(at[k]), int(at[k + 1])
            if b - a >= words:
                yield lo + k, np.unique(grams[a : b - words + 1])
            elif b > a:
                s = U(b - a)
                with np.errstate(over="ignore"):
                    one = mix(np.array([np.sum(h[a:b] * GRAM[: b - a], dtype=U) ^ (s + U(0x5851F42D4C957F2D))], U))
                yield lo + k, one
            else:
                yield lo + k, np.zeros(0, U)


def hash_family(n: int) -> tuple[np.ndarray, np.ndarray]:
    a = mix(np.arange(1, n + 1, dtype=U) * U(0x632BE59BD9B4E019)) | U(1)
    return a, mix(a ^ U(0x2545F4914F6CDD1D))


def signature(shingles: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    low = np.full(len(a), np.iinfo(np.uint64).max, U)
    for i in range(0, len(shingles), 512):
        np.minimum(low, (shingles[i : i + 512, None] * a + b).min(axis=0), out=low)
    return low


def _sketch(cfg: MinHashConfig):
    schema = pa.schema([("doc_id", pa.int64()), ("n_shingles", pa.int64()), ("cls", pa.binary()), ("bands", pa.list_(pa.int64())), ("sig", pa.binary())])

    def run(batches):
        a, b = hash_family(cfg.bands * cfg.rows)
        no = np.arange(cfg.bands, dtype=U) * U(0x9E3779B97F4A7C15)
        for batch in batches:
            ids = batch.column(0)
            rows, n, cls, keys, sigs = [], [], [], [], []
            for row, s in shingle_sets(batch.column(1), cfg.words):
                rows.append(row)
                n.append(len(s))
                if len(s):
                    cls.append(blake2b(s.tobytes(), digest_size=16).digest())
                    sig = signature(s, a, b)
                    keys.append(mix((mix(sig).reshape(cfg.bands, cfg.rows) * GRAM[: cfg.rows]).sum(axis=1, dtype=U) ^ no).view(np.int64))
                    sigs.append((sig >> U(48)).astype(np.uint16).tobytes())
                else:
                    cls.append(None)
                    keys.append(None)
                    sigs.append(None)
                if len(rows) == 1000:
                    yield pa.RecordBatch.from_arrays([ids.take(pa.array(rows)), pa.array(n, pa.int64()), pa.array(cls, pa.binary()), pa.array(keys, pa.list_(pa.int64())), pa.array(sigs, pa.binary())], schema=schema)
                    rows, n, cls, keys, sigs = [], [], [], [], []
            if rows:
                yield pa.RecordBatch.from_arrays([ids.take(pa.array(rows)), pa.array(n, pa.int64()), pa.array(cls, pa.binary()), pa.array(keys, pa.list_(pa.int64())), pa.array(sigs, pa.binary())], schema=schema)

    return run


def reaches(x: np.ndarray, y: np.ndarray, percent: int) -> bool:
    """100 * intersection >= percent * union, for sorted distinct arrays."""
    small, large = (x, y) if len(x) <= len(y) else (y, x)
    if 100 * len(small) < percent * len(large):
        return False
    at = np.searchsorted(large, small)
    at[at == len(large)] = 0
    both = int(np.count_nonzero(large[at] == small))
    return 100 * both >= percent * (len(x) + len(y) - both)


def _confirm(cfg: MinHashConfig):
    """Pairs (u, v, text_u, text_v) -> pairs that reach the threshold."""
    schema = pa.schema([("u", pa.int64()), ("v", pa.int64())])

    def run(batches):
        for batch in batches:
            left = dict(shingle_sets(batch.column(2), cfg.words))
            right = dict(shingle_sets(batch.column(3), cfg.words))
            ok = pa.array([reaches(left[i], right[i], cfg.percent) for i in range(batch.num_rows)], pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(ok), batch.column(1).filter(ok)], schema=schema)

    return run


def _block_links(cfg: MinHashConfig):
    """Members (rep, label, sig, text) of a block pair -> spanning links across labels.

    A pair is confirmed on full sets unless its signatures show that it cannot
    reach the threshold: more than four standard errors below it.
    """
    k = cfg.bands * cfg.rows
    s = cfg.percent / 100
    least = (s - 4 * np.sqrt(s * (1 - s) / k)) * k
    schema = pa.schema([("u", pa.int64()), ("v", pa.int64())])

    def run(group: pa.Table) -> pa.Table:
        reps = group.column("rep").to_numpy()
        sig = np.frombuffer(b"".join(group.column("sig").to_pylist()), np.uint16).reshape(len(reps), k)
        root = {}

        def find(x):
            while root.setdefault(x, x) != x:
                root[x] = root[root[x]]
                x = root[x]
            return x

        labels = group.column("label").to_pylist()
        side = group.column("b").to_numpy()
        within = group.column("b0")[0] == group.column("b1")[0]  # else only pairs across the two blocks
        text = group.column("text").combine_chunks()
        sets: dict[int, np.ndarray] = {}

        def full(i):
            if i not in sets:
                sets[i] = next(shingle_sets(text.slice(i, 1), cfg.words))[1]
            return sets[i]

        us, vs = [], []
        for i in range(1, len(reps)):
            same = (sig[:i] == sig[i]).sum(axis=1)
            near = np.flatnonzero((same >= least) if within else (same >= least) & (side[:i] != side[i]))
            for j in near[np.argsort(-same[near], kind="stable")]:
                x, y = find(labels[i]), find(labels[j])
                if x != y and reps[i] != reps[j] and reaches(full(i), full(int(j)), cfg.percent):
                    root[x] = y
                    us.append(int(reps[i]))
                    vs.append(int(reps[j]))
        return pa.table([pa.array(us, pa.int64()), pa.array(vs, pa.int64())], schema=schema)

    return run


def near_duplicates(docs: DataFrame, cfg: MinHashConfig = MinHashConfig(), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: doc_id, n_shingles, component_id, kept.

    Null and wordless texts have an empty set and link with nothing; shorter texts
    are one shingle. Rows that repeat an id are judged each by its own text. A row
    without id links with nothing and is kept. An empty table gives an empty
    result; other columns are not read.
    """
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    sketch = stored(docs.mapInArrow(_sketch(cfg), "doc_id long, n_shingles long, cls binary, bands array<long>, sig binary"), "minhash")
    classes = stored(sketch.where("n_shingles > 0 and doc_id is not null").groupBy("cls").agg(F.min("doc_id").alias("rep"), F.any_value("bands").alias("bands"), F.any_value("sig").alias("sig")), "classes")
    member = classes.select("rep", F.explode("bands").alias("band"))
    shared = member.groupBy("band").agg(F.min("rep").alias("hub"), F.count("*").alias("m"), F.sum(F.xxhash64("rep").cast("decimal(38,0)")).alias("who")).where("m > 1")
    member = stored(member.join(shared, "band").select("band", "rep", "hub", "m", "who"), "bands")
    # Ids, signatures and texts of classes that share a band grow with the corpus: joined by shuffle at any size.
    texts = stored(docs.join(member.select(F.col("rep").alias("doc_id")).distinct().hint("merge"), "doc_id").dropDuplicates(), "texts").select(F.col("doc_id").alias("rep"), "text")

    first = member.groupBy("rep").agg(F.min("hub").alias("hub")).where("rep <> hub")
    asked = first.join(texts.hint("merge"), "rep").join(texts.select(F.col("rep").alias("hub"), F.col("text").alias("hub_text")).hint("merge"), "hub")
    links = stored(asked.select(F.col("rep").alias("u"), F.col("hub").alias("v"), "text", "hub_text").mapInArrow(_confirm(cfg), "u long, v long").distinct(), "links")

    # Bands whose members differ in label, without pairs refuted above and without bands of the same members.
    joined = stored(components(links), "joined")
    label = member.join(joined.select(F.col("node").alias("rep"), F.col("component").alias("to")), "rep", "left").select("band", "rep", "m", "who", F.coalesce("to", "rep").alias("label"))
    hubs = first.select("rep", F.col("hub").alias("asked"))
    label = label.join(hubs, "rep", "left")
    open_ = label.groupBy("band").agg(F.min("label").alias("lo"), F.max("label").alias("hi"), F.any_value("m").alias("m"), F.any_value("who").alias("who"), F.min("rep").alias("r0"), F.max("rep").alias("r1"), F.max_by("asked", "rep").alias("r1_asked"))
    open_ = open_.where("lo <> hi and not (m = 2 and r1_asked <=> r0)")
    open_ = open_.groupBy("m", "who", "r0", "r1").agg(F.min("band").alias("band"))
    cut = F.ceil(F.col("m") / cfg.block).cast("int")
    block = label.select("band", "rep", "label").join(open_.select("band", "m"), "band").withColumn("g", cut).withColumn("b", F.pmod(F.xxhash64("rep"), F.col("g")).cast("int"))
    block = block.withColumn("o", F.explode(F.sequence(F.lit(0), F.col("g") - 1))).select("band", F.least("b", "o").alias("b0"), F.greatest("b", "o").alias("b1"), "b", "rep", "label")
    sigs = classes.select("rep", "sig")
    more = block.join(sigs.hint("merge"), "rep").join(texts.hint("merge"), "rep").groupBy("band", "b0", "b1").applyInArrow(_block_links(cfg), "u long, v long")
    found = components(joined.select(F.col("node").alias("u"), F.col("component").alias("v")).unionByName(more))

    # Classes that share an id are one node, hence the least id over rows of a node.
    of_class = classes.select("cls", "rep").join(found.select(F.col("node").alias("rep"), "component"), "rep", "left").select("cls", F.coalesce("component", "rep").alias("component_id"))
    out = sketch.select("doc_id", "n_shingles", "cls").join(of_class, "cls", "left")
    out = out.select("doc_id", "n_shingles", F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id")).alias("component_id"))
    return out.withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))


def keep_one(docs: DataFrame, cfg: MinHashConfig = MinHashConfig()) -> DataFrame:
    """One document of each group of near-duplicates, in the columns of docs: that of the smallest doc_id.

    Of rows that repeat an id one stays; rows without id stay.
    """
    found = stored(near_duplicates(docs, cfg).select("doc_id", "kept"), "kept")
    # The ids that stay grow with the corpus: never a broadcast, at any size.
    keep = found.where("kept").select(F.col("doc_id").alias("__id")).distinct().hint("merge")
    out = docs.join(keep, docs["doc_id"].eqNullSafe(F.col("__id")), "left_semi")
    rows, ids = found.where("doc_id is not null").agg(F.count("*"), F.countDistinct("doc_id")).first()
    if rows == ids:
        return out
    return out.where("doc_id is not null").dropDuplicates(["doc_id"]).unionByName(out.where("doc_id is null"))
