"""Nearest neighbours by a forest of hash prefixes.

Every tree hashes a vector to a long string of bits, one for each of its random
directions, and keeps the vectors sorted by that string. A query descends in each
tree to the longest prefix that it shares with anything, then ascends in all trees
at once, a bit at a time, until the prefixes of that length hold enough candidates;
all of them are compared exactly. How many are enough is a number (`candidates`) and,
for data without structure, a share of all vectors as well (`share`).

Vectors are dealt to shards: a tree's prefix of fixed length, cut into blocks of about
BLOCK vectors, so a prefix that a third of all vectors share is many shards. How many
vectors the short prefixes hold is counted first, for at most TREES * 2 ** COUNTED
prefixes, whatever the number of vectors; these counters and the directions are all
that is broadcast. Queries whose short prefixes still hold enough descend inside the
shards: their strings meet the sorted strings there, and the counts of each of the
longer prefixes, summed over shards, say where they ascend to. Then a query goes to
the shards below its level, which multiply it with the vectors of its prefix and return
each query's best; a window merges them.

Largest inner product is turned into smallest angle by one more coordinate, which
makes all vectors equally long; queries have 0 there. Equal vectors are one entry
of the index with their smallest ids, as many as a result can hold.

Results for odd input: vectors that are null, empty, zero, or hold nulls or non-finite
components take no part, as vectors or as queries; vectors of several lengths are
searched apart, each among those of its length; null ids take no part; ties go to the
smaller id; an empty table gives no rows; rows that repeat an id with the same vector
count once; further columns are not read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..shipping import ship
from ..storage import materialise

#: Trees, bits of a string, longest prefix that is counted for all vectors, vectors of a shard.
TREES, BITS, COUNTED, BLOCK = 24, 32, 16, 8192
#: Candidates that a query's prefixes must hold over all trees: a number, and a share of all vectors.
CANDIDATES, SHARE = 2000, 0.0
NEIGHBOURS = 20
_ENTRY = "_id long, _key binary, _norm double, _v array<float>, _dim int"


def _clean(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows that can take part: id, digest of the vector, its squared length, the vector, its number of components."""
    for b in rows:
        ids, keys, norms, vecs = [], [], [], []
        for i, x in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
            if i is None or not x or None in x:
                continue
            v = np.array(x, np.float32) + np.float32(0)  # -0.0 becomes 0.0
            n = float((v.astype(np.float64) ** 2).sum())
            if np.isfinite(v).all() and n > 0:
                ids.append(i), keys.append(hashlib.blake2b(v.tobytes(), digest_size=16).digest()), norms.append(n), vecs.append(v)
        dims = pa.array([len(v) for v in vecs], pa.int32())
        yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(keys, pa.binary()), pa.array(norms, pa.float64()), pa.array(vecs, pa.list_(pa.float32())), dims], names=["_id", "_key", "_norm", "_v", "_dim"])


def directions(dim: int, trees: int = TREES, bits: int = BITS) -> np.ndarray:
    """(trees * bits, dim + 1) directions; those of a tree are orthogonal as far as they can be."""
    rng, out = np.random.default_rng(11), []
    for _ in range(trees):
        rows = []
        while len(rows) < bits:
            rows += list(np.linalg.qr(rng.standard_normal((dim + 1, dim + 1)))[0].T)
        out += rows[:bits]
    return np.array(out)


def hash_strings(x: np.ndarray, largest: float, dirs: np.ndarray, centre: np.ndarray, trees: int, is_query: bool) -> np.ndarray:
    """(rows, trees) bit strings as integers, the first direction the highest bit."""
    more = np.zeros(len(x)) if is_query else np.sqrt(np.maximum(0.0, largest - (x**2).sum(1)))
    bits = (np.column_stack([x, more]) - centre) @ dirs.T > 0
    bits = bits.reshape(len(x), trees, -1)
    return bits @ (np.uint64(1) << np.arange(bits.shape[2] - 1, -1, -1, dtype=np.uint64))


def _hashed(largest: float, dirs: np.ndarray, centre: np.ndarray, trees: int, is_query: bool):
    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in rows:
            if not b.num_rows:
                continue
            x = np.stack(b.column(1).to_numpy(zero_copy_only=False)).astype(np.float64)
            h = hash_strings(x, largest, dirs, centre, trees, is_query).astype(np.int64)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.FixedSizeListArray.from_arrays(pa.array(h.ravel()), trees).cast(pa.list_(pa.int64()))], names=["_id", "_v", "_h"])

    return run


def levels(strings: np.ndarray, counts: list[np.ndarray], wanted: float) -> np.ndarray:
    """For each query (row of strings of as many bits as are counted) the longest prefix
    length at which its prefixes hold `wanted` vectors over all trees; 0 if none does.
    counts[d][t, p] counts prefix p of d bits in tree t."""
    out = np.zeros(len(strings), np.int64)
    depth = len(counts) - 1
    trees = np.arange(strings.shape[1])
    for d in range(1, depth + 1):  # all prefixes of a length are shorter ones' parts, so the last that holds enough is the longest
        held = counts[d][trees, strings >> (depth - d)].sum(1)
        out[held >= wanted] = d
    return out


def _held_below(depth: int):
    """How many vectors of a shard share each longer prefix with each query sent to it."""

    def run(part: pd.DataFrame) -> pd.DataFrame:
        is_query = part["_level"].to_numpy() >= 0
        strings = np.sort(part["_string"].to_numpy()[~is_query])
        ids, own = part["_id"].to_numpy()[is_query], part["_string"].to_numpy()[is_query]
        out = []
        for d in range(depth + 1, BITS + 1):
            short, p = strings >> (BITS - d), own >> (BITS - d)
            n = np.searchsorted(short, p, "right") - np.searchsorted(short, p, "left")
            if not n.any():
                break
            out.append(pd.DataFrame({"_id": ids[n > 0], "_depth": d, "n": n[n > 0]}))
        return pd.concat(out) if out else pd.DataFrame({"_id": pd.Series(dtype="int64"), "_depth": pd.Series(dtype="int64"), "n": pd.Series(dtype="int64")})

    return run


def best_of(q: np.ndarray, v: np.ndarray, ids: np.ndarray, m: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(query's row, id, product) of the `m` largest products of each query, ties to smaller ids."""
    s = q @ v.T
    last = np.partition(s, s.shape[1] - m, axis=1)[:, s.shape[1] - m]
    # Products may differ in the last bits from those of single pairs, which decide.
    row, col = np.nonzero(s >= (last - 1e-9 * (1 + np.abs(last)))[:, None])
    exact = np.concatenate([(q[row[i : i + 65_536]] * v[col[i : i + 65_536]]).sum(1) for i in range(0, len(row), 65_536)])
    order = np.lexsort((ids[col], -exact, row))
    row, col, exact = row[order], col[order], exact[order]
    place = np.arange(len(row)) - np.searchsorted(row, row)
    keep = place < m
    return row[keep], ids[col[keep]], exact[keep]


def _search(k: int, shard_bits: int):
    """Exact products of a shard's vectors and the queries sent to it."""

    def run(part: pd.DataFrame) -> pd.DataFrame:
        part = part.sort_values("_string", kind="stable")
        is_query = part["_level"].to_numpy() >= 0
        vec, qry = part[~is_query], part[is_query]
        out: list[pd.DataFrame] = []
        if len(vec) and len(qry):
            v, ids, strings = np.stack(vec["_v"].to_numpy()).astype(np.float64), vec["_id"].to_numpy(), vec["_string"].to_numpy()
            for level, some in qry.groupby("_level"):
                # Within the shard, the vectors that share the query's prefix are a run of the sorted strings.
                deep = level > shard_bits
                shift = BITS - int(level)
                own = some["_string"].to_numpy() >> shift if deep else np.zeros(len(some), np.int64)
                for prefix in np.unique(own):
                    lo, hi = np.searchsorted(strings >> shift, [prefix, prefix + 1]) if deep else (0, len(strings))
                    if lo == hi:
                        continue
                    pick = some[own == prefix]
                    for at in range(0, len(pick), 512):
                        block = pick.iloc[at : at + 512]
                        q = np.stack(block["_v"].to_numpy()).astype(np.float64)
                        row, rep, score = best_of(q, v[lo:hi], ids[lo:hi], min(k + 1, hi - lo))
                        out.append(pd.DataFrame({"query_id": block["_id"].to_numpy()[row], "_rep": rep, "score": score}))
        return pd.concat(out) if out else pd.DataFrame({"query_id": pd.Series(dtype="int64"), "_rep": pd.Series(dtype="int64"), "score": pd.Series(dtype="float64")})

    return run


def _below(string: int, level: int, shard_bits: int) -> range:
    """Shards that a query's prefix of `level` bits covers."""
    if level >= shard_bits:
        p = string >> (BITS - shard_bits)
        return range(p, p + 1)
    p, more = string >> (BITS - level) if level else 0, shard_bits - level
    return range(p << more, (p + 1) << more)


def _forest(clean: DataFrame, asked_ids: DataFrame, dim: int, k: int, candidates: int, share: float, trees: int) -> DataFrame:
    """`nearest` among clean vectors of one length."""
    spark = clean.sparkSession
    # Equal vectors: their smallest ids, enough for any result; the window drops the others before the shuffle.
    ranked = clean.withColumn("_r", F.row_number().over(Window.partitionBy("_key").orderBy("_id"))).where(F.col("_r") <= k + 1)
    reps = materialise(ranked.select("_id", "_key", "_norm", "_v", "_r"), "entries")
    index = reps.where("_r = 1")
    largest, n = index.agg(F.max("_norm"), F.count("*")).first()
    mean = index.select(*[F.avg(F.col("_v")[i].cast("double")).alias(f"m{i}") for i in range(dim)]).first()
    centre = np.array([*mean, 0.0]) / 2  # half-way to the mean spreads skewed data and keeps angles about the origin
    dirs = directions(dim, trees)

    strings = "_id long, _v array<float>, _h array<long>"
    hashed = materialise(index.select("_id", "_v").mapInArrow(_hashed(float(largest), dirs, centre, trees, False), strings), "hashed")
    queries = clean.join(asked_ids, F.col("_id") == F.col("_qid"), "left_semi")
    asked = queries.select("_id", "_v").mapInArrow(_hashed(float(largest), dirs, centre, trees, True), strings)

    shard_bits = int(min(COUNTED, max(0, np.ceil(np.log2(max(1.0, n / BLOCK))))))
    depth = min(COUNTED, shard_bits + 3)
    counted = hashed.select(F.posexplode("_h").alias("_tree", "_s")).groupBy("_tree", F.shiftright("_s", BITS - depth).alias("_p")).agg(F.count("*").alias("n")).toArrow()
    counts = [np.zeros((trees, 1 << d), np.int64) for d in range(depth + 1)]
    counts[depth][counted["_tree"].to_numpy(), counted["_p"].to_numpy()] = counted["n"].to_numpy()  # at most trees * 2 ** COUNTED rows
    for d in range(depth - 1, -1, -1):
        counts[d] = counts[d + 1].reshape(trees, -1, 2).sum(2)
    blocks = np.maximum(1, -(-counts[shard_bits] // BLOCK))
    wanted = min(trees * n, max(candidates, share * n, trees * 2 * (k + 1)))  # trees repeat each other's candidates: a small index needs more of them
    shared = spark.sparkContext.broadcast((counts, blocks))
    shape = "_tree int, _shard long, _block int, _id long, _v array<float>, _string long, _level int"

    def level_of(rows: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in rows:
            if len(part):
                yield part.assign(_level=levels(np.stack(part["_h"].to_numpy()) >> (BITS - depth), shared.value[0], wanted))

    def to_shards(vectors: bool):
        def run(rows: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            _, blk = shared.value
            for part in rows:
                h = np.stack(part["_h"].to_numpy()) if len(part) else np.zeros((0, trees), np.int64)
                for t in range(trees):
                    p = h[:, t] >> (BITS - shard_bits)
                    at = (part["_id"].to_numpy() * 2654435761 % (1 << 32) >> 7) % blk[t, p]
                    yield pd.DataFrame({"_tree": t, "_shard": p, "_block": at, "_id": part["_id"], "_v": part["_v"] if vectors else None, "_string": h[:, t], "_level": -1})

        return run

    def to_queries(vectors: bool):
        def run(rows: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            _, blk = shared.value
            for part in rows:
                if not len(part):
                    continue
                h, level = np.stack(part["_h"].to_numpy()), part["_level"].to_numpy()
                for t in range(trees):
                    go = [(i, s, b) for i in range(len(part)) for s in _below(int(h[i, t]), int(level[i]), shard_bits) for b in range(blk[t, s])]
                    row = [g[0] for g in go]
                    yield pd.DataFrame({"_tree": t, "_shard": [g[1] for g in go], "_block": [g[2] for g in go], "_id": part["_id"].to_numpy()[row], "_v": part["_v"].to_numpy()[row] if vectors else None, "_string": h[row, t], "_level": level[row]})

        return run

    levelled = materialise(asked.mapInPandas(level_of, f"{strings}, _level int"), "levels")
    if not (deep := levelled.where(F.col("_level") == depth)).isEmpty():
        met = hashed.mapInPandas(to_shards(False), shape).unionByName(deep.mapInPandas(to_queries(False), shape)).drop("_v")
        held = met.groupBy("_tree", "_shard", "_block").applyInPandas(_held_below(depth), "_id long, _depth int, n long")
        deeper = held.groupBy("_id", "_depth").agg(F.sum("n").alias("n")).where(F.col("n") >= wanted).groupBy("_id").agg(F.max("_depth").alias("_deeper"))
        levelled = materialise(levelled.join(deeper, "_id", "left").select("_id", "_v", "_h", F.coalesce("_deeper", "_level").alias("_level")), "levels")

    dealt = hashed.mapInPandas(to_shards(True), shape).unionByName(levelled.mapInPandas(to_queries(True), shape))
    found = dealt.groupBy("_tree", "_shard", "_block").applyInPandas(_search(k, shard_bits), "query_id long, _rep long, score double").distinct()
    # A result needs at most k + 1 entries, as its query may be one of them.
    best = found.withColumn("_r", F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "_rep"))).where(F.col("_r") <= k + 1).drop("_r")
    members = reps.select(F.col("_id").alias("vec_id"), "_key").join(reps.where("_r = 1").select(F.col("_id").alias("_rep"), "_key"), "_key").select("_rep", "vec_id")
    every = materialise(best, "found").join(materialise(members, "members"), "_rep").where("vec_id <> query_id").select("query_id", "vec_id", "score").distinct()
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")).cast("int")
    return every.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def nearest(vectors: DataFrame, is_query: Column, k: int = NEIGHBOURS, id_col: str = "vec_id", vector_col: str = "embedding", candidates: int = CANDIDATES, share: float = SHARE, trees: int = TREES) -> DataFrame:
    """(query_id, rank, vec_id, score) of each query's `k` largest inner products among
    all other rows, found through the forest. A query collects `candidates`, counted over
    the trees, or `share` of all distinct vectors if that is more."""
    spark = vectors.sparkSession
    ship(spark)
    flat = vectors.select(F.col(id_col).cast("long").alias("_id"), F.col(vector_col).alias("_v"), is_query.alias("_q"))
    clean = materialise(flat.select("_id", "_v").mapInArrow(_clean, _ENTRY).distinct(), "vectors")
    asked_ids = materialise(flat.where("_q").select(F.col("_id").alias("_qid")).distinct(), "query-ids")
    out = spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    for r in clean.groupBy("_dim").count().orderBy("_dim").collect():  # one row for each length
        out = out.unionByName(_forest(clean.where(F.col("_dim") == r["_dim"]).drop("_dim"), asked_ids, r["_dim"], k, candidates, share, trees))
    return out
