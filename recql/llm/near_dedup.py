"""Near duplicates: min-max hashing, banding, and exact confirmation on full sets.

Each permutation gives two signature values, its minimum and its maximum over a
document's shingles, so 40 permutations give 80 values. Bands of 4 values make
candidates: at a similarity of 0.8 a pair shares none of 20 bands with probability
3e-5, at 0.85 with 4e-7. All confirmations count full sets.

Work is arranged so that no group of copies meets in one task or is spelled out in pairs:

1. Documents with equal sets fall together on a digest of the set (a grouped minimum)
   and are one node from there on.
2. In each bucket the members are chained, in sub-buckets by a salt (as many as the
   square root of the members) and then over the sub-buckets' first members: as many
   pairs as members, no hub. Pairs whose sizes alone rule a link out go before any text moves.
3. Confirmed links give components. Buckets in which several components still meet
   are compared in full: members are dealt into classes of set size, of which only
   equal and neighbouring ones can hold a link, and those into blocks of bounded
   number and weight. Each block pair is a task's work, counts intersections by matrix
   product and returns a spanning forest of its links. So every candidate pair is
   compared or already connected; none is capped.

Results for odd input: null texts, empty texts and texts without words have no
shingles and link with nothing; texts under five words count as one shingle; rows
are judged one by one, also where they repeat an id, be their texts equal or not; a
row with a null id takes part, and its class is named by the smallest id that is not
null, if there is one; very long texts are hashed whole. `drop_near_copies` keeps one
row of each class, that of the smallest id (null ids last; of an id's several texts the
one of the smallest SHA-256), so no text goes for the sake of another with its id.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..components import components
from ..storage import materialise
from .common import batches, claim, keep_rows, mix, narrow, shingle_set, texts

WIDTH, PERMUTATIONS, ROWS = 5, 40, 4
BANDS = 2 * PERMUTATIONS // ROWS
#: Members of a block in full comparison, and shingles of its members together.
BLOCK, BLOCK_SHINGLES = 384, 500_000

_rng = np.random.default_rng(20240131)
_MUL = _rng.integers(0, 2**63, PERMUTATIONS, np.uint64) * np.uint64(2) + np.uint64(1)
_ADD = _rng.integers(0, 2**64, PERMUTATIONS, np.uint64, endpoint=False)


def signature(shingles: np.ndarray) -> np.ndarray:
    """Minimum and maximum of the set under each permutation, side by side."""
    out = np.empty(2 * PERMUTATIONS, np.uint64)
    step = max(1, 200_000 // max(1, len(shingles)))
    for i in range(0, PERMUTATIONS, step):
        v = shingles * _MUL[i : i + step, None] + _ADD[i : i + step, None]
        v ^= v >> np.uint64(29)
        v *= np.uint64(0x94D049BB133111EB)
        out[2 * i : 2 * (i + step) : 2] = v.min(axis=1)
        out[2 * i + 1 : 2 * (i + step) : 2] = v.max(axis=1)
    return out


def band_keys(signatures: np.ndarray) -> np.ndarray:
    """(documents, BANDS) signed 64-bit keys; a key names its band too."""
    sig = signatures.reshape(len(signatures), BANDS, ROWS)
    acc = np.broadcast_to(np.arange(1, BANDS + 1, dtype=np.uint64), sig.shape[:2]).copy()
    for r in range(ROWS):
        acc = mix(acc * np.uint64(0x9E3779B97F4A7C15) + sig[:, :, r])
    return acc.view(np.int64)


def _sketch(width: int):
    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("near copies", bool)
        for b in batches(rows):
            sets = [shingle_set(t, width) for t in texts(b.column(1))]
            keys = band_keys(np.stack([signature(s) if len(s) else np.zeros(2 * PERMUTATIONS, np.uint64) for s in sets]))
            digest = [hashlib.blake2b(s.tobytes(), digest_size=16).digest() if len(s) else None for s in sets]
            bands = pa.ListArray.from_arrays(pa.array(np.arange(len(sets) + 1, dtype=np.int32) * BANDS), pa.array(keys.ravel()))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array([len(s) for s in sets], pa.int64()), pa.array(digest, pa.binary()), bands], names=["_id", "_sha", "n_shingles", "digest", "bands"])

    return run


def sketches(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH) -> DataFrame:
    """Digest of the text, set size, digest of the set and band keys of each document."""
    rows = narrow(docs, id_col, text_col).withColumn("_sha", F.unhex(F.sha2("_text", 256)))
    return rows.mapInArrow(_sketch(width), "_id long, _sha binary, n_shingles long, digest binary, bands array<long>")


def _chain(keys: DataFrame) -> DataFrame:
    """Pairs (a, b) that chain the members `node` of each bucket `key` of `_m` members; `a_size`
    and `b_size` are their set sizes."""
    member = F.struct("node", "size")
    salt = F.pmod(F.xxhash64("node"), F.ceil(F.sqrt("_m")).cast("long"))
    first = keys.withColumn("salt", salt).withColumn("a", F.lag(member).over(Window.partitionBy("key", "salt").orderBy("node")))
    heads = first.where("a is null").select("key", "node", "size").withColumn("a", F.lag(member).over(Window.partitionBy("key").orderBy("node")))
    pair = [F.col("a.node").alias("a"), F.col("node").alias("b"), F.col("a.size").alias("a_size"), F.col("size").alias("b_size")]
    return first.where("a is not null").select(*pair).union(heads.where("a is not null").select(*pair))


def _jaccard_at_least(x: np.ndarray, y: np.ndarray, percent: int) -> bool:
    if 100 * min(len(x), len(y)) < percent * max(len(x), len(y)):
        return False
    both = len(np.intersect1d(x, y, assume_unique=True))
    return 100 * both >= percent * (len(x) + len(y) - both)


def _confirm(width: int, percent: int):
    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("near copies", bool)
        last: tuple[bytes, np.ndarray] | None = None
        for b in batches(rows):
            held = []
            for x, y in zip(texts(b.column(2)), texts(b.column(3)), strict=True):
                if last is None or last[0] != x:
                    last = (x, shingle_set(x, width))
                held.append(_jaccard_at_least(last[1], shingle_set(y, width), percent))
            yield pa.RecordBatch.from_arrays([b.column(0).filter(pa.array(held, pa.bool_())), b.column(1).filter(pa.array(held, pa.bool_()))], names=["a", "b"])

    return run


def _block_links(width: int, percent: int):
    """Links inside one pair of blocks of a bucket, as a forest over the components known before."""

    def run(part: pd.DataFrame) -> pd.DataFrame:
        claim("near copies", bool)
        part = part.drop_duplicates("node").reset_index(drop=True)
        up: dict[int, int] = {}

        def find(x: int) -> int:
            while (p := up.get(x, x)) != x:
                up[x] = up.get(p, p)
                x = p
            return x

        sets = [shingle_set(t.encode("utf-8", "surrogatepass"), width) for t in part["_text"]]
        size = np.array([len(s) for s in sets], np.int64)
        ids, label = part["node"].tolist(), part["label"].tolist()
        known, inverse = np.unique(np.concatenate(sets), return_inverse=True)
        both = np.zeros((len(ids), len(ids)), np.float32)
        owner = np.repeat(np.arange(len(ids)), size)
        for lo in range(0, len(known), 8192):  # incidence in slices of the shingles
            take = (inverse >= lo) & (inverse < lo + 8192)
            inc = np.zeros((len(ids), 8192), np.float32)
            inc[owner[take], inverse[take] - lo] = 1
            both += inc @ inc.T
        inter = np.rint(both).astype(np.int64)
        ok = np.triu(100 * inter >= percent * (size[:, None] + size[None, :] - inter), 1)
        found = []
        for i, j in zip(*np.nonzero(ok), strict=True):
            x, y = find(label[i]), find(label[j])
            if x != y:
                up[max(x, y)] = min(x, y)
                found.append((ids[i], ids[j]))
        return pd.DataFrame(found, columns=["a", "b"]).astype("int64")

    return run


def _labelled(keys: DataFrame, links: DataFrame) -> DataFrame:
    comp = materialise(components(links).withColumnRenamed("component", "_c"), "labels")
    return keys.join(comp, "node", "left").withColumn("label", F.coalesce("_c", "node")).drop("_c")


def _node_texts(docs: DataFrame, sk: DataFrame, nodes: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(node, _text), one row for each node: the text of the row that stands for it."""
    rows = narrow(docs, id_col, text_col).withColumn("_key", F.unhex(F.sha2("_text", 256)))
    again = materialise(sk.groupBy("_id", "_sha").agg(F.count("*").alias("_n")).where("_n > 1").select("_id", F.col("_sha").alias("_key")), "repeated")
    if not again.isEmpty():  # rows that repeat id and text: one each, summed up before they move
        same = [rows["_id"].eqNullSafe(again["_id"]), rows["_key"] == again["_key"]]
        one = rows.join(again, same, "left_semi").groupBy("_id", "_key").agg(F.first("_text").alias("_text"))
        rows = rows.join(again, same, "left_anti").unionByName(one.select("_id", "_text", "_key"))
    nodes = nodes.hint("merge")  # one way at every size: a broadcast would fit small inputs only
    return rows.join(nodes, [rows["_id"].eqNullSafe(nodes["low"]["id"]), rows["_key"] == nodes["low"]["sha"]]).select("node", "_text")


def _full_comparison(open_keys: DataFrame, texts_of: DataFrame, width: int, percent: int) -> DataFrame | None:
    """Links within the buckets of `open_keys` (key, node, size, label) in which several labels meet."""
    met = open_keys.groupBy("key").agg(F.min("label").alias("_lo"), F.max("label").alias("_hi")).where("_lo <> _hi").select("key")
    step = float(np.log(100 / percent)) * 1.0001 if percent < 100 else 1.0
    level = F.floor(F.log(F.col("size").cast("double")) / step).cast("int")
    some = materialise(open_keys.join(met, "key", "left_semi").withColumn("_level", level), "open-members")
    if some.isEmpty():
        return None
    blocks = F.greatest(F.ceil(F.count("*") / BLOCK), F.ceil(F.sum("size") / BLOCK_SHINGLES)).cast("int")
    sizes = materialise(some.groupBy("key", "_level").agg(blocks.alias("_blocks")), "open-levels")
    dealt = some.join(sizes, ["key", "_level"]).withColumn("_own", F.pmod(F.xxhash64("node"), F.col("_blocks")).cast("int"))
    block = lambda level, i: F.struct(level.alias("level"), i.alias("i"))
    own = block(F.col("_level"), F.col("_own"))
    within = dealt.withColumn("_other", F.explode(F.transform(F.sequence(F.lit(0), F.col("_blocks") - 1), lambda i: block(F.col("_level"), i))))
    beside = []
    for d in (1, -1):
        near = sizes.select("key", (F.col("_level") - d).alias("_level"), F.col("_level").alias("_up"), F.col("_blocks").alias("_above"))
        beside.append(dealt.join(near, ["key", "_level"]).withColumn("_other", F.explode(F.transform(F.sequence(F.lit(0), F.col("_above") - 1), lambda i: block(F.col("_up"), i)))))
    cols = ["node", "label", "key", F.least(own, F.col("_other")).alias("_i"), F.greatest(own, F.col("_other")).alias("_j")]
    groups = within.select(*cols).unionByName(beside[0].select(*cols)).unionByName(beside[1].select(*cols))
    return groups.join(texts_of, "node").groupBy("key", "_i", "_j").applyInPandas(_block_links(width, percent), "a long, b long")


def _classed(docs: DataFrame, id_col: str, text_col: str, percent: int, width: int) -> DataFrame:
    """(_id, _sha, n_shingles, low, class_low) for each row: the (id, sha) that stands for
    the row's set and the one that stands for its class; null without shingles."""
    sk = materialise(sketches(docs, id_col, text_col, width), "sketches")
    # Null ids come last, so that they stand for a set or class only where nothing else does.
    low = F.struct(F.col("_id").isNull().alias("none"), F.col("_id").alias("id"), F.col("_sha").alias("sha"))
    sets = sk.where("digest is not null").groupBy("digest").agg(F.min(low).alias("low"), F.first("bands").alias("bands"), F.first("n_shingles").alias("size"))
    nodes = materialise(sets.withColumn("node", F.monotonically_increasing_id()), "nodes")
    keys = nodes.select("node", "size", F.explode("bands").alias("key"))
    shared = materialise(keys.groupBy("key").agg(F.count("*").alias("_m")).where("_m > 1"), "shared")
    keys = materialise(keys.join(shared, "key").select("node", "size", "key", "_m"), "bands")
    could = 100 * F.least("a_size", "b_size") >= percent * F.greatest("a_size", "b_size")
    pairs = materialise(_chain(keys).where(could).select("a", "b").distinct(), "pairs")
    # Only sets that share a bucket with another are compared; their texts move once.
    met = nodes.select("node", "low").join(keys.select("node").distinct(), "node", "left_semi")
    texts_of = materialise(_node_texts(docs, sk, materialise(met, "met"), id_col, text_col), "texts")
    side = lambda name: texts_of.select(F.col("node").alias(name), F.col("_text").alias(f"_t{name}"))
    with_texts = pairs.join(side("a"), "a").join(side("b"), "b").select("a", "b", "_ta", "_tb")
    links = materialise(with_texts.mapInArrow(_confirm(width, percent), "a long, b long").distinct(), "links")

    # Buckets where several components meet. A bucket of two is settled already.
    open_keys = materialise(_labelled(keys.where("_m > 2"), links), "open")
    if (more := _full_comparison(open_keys, texts_of, width, percent)) is not None:
        links = materialise(links.union(more), "links")
    named = nodes.select("digest", "node", "low").join(materialise(components(links), "labels"), "node", "left").withColumn("_class", F.coalesce("component", "node"))
    lows = materialise(named.groupBy("_class").agg(F.min("low").alias("class_low")), "class-names")
    placed = materialise(named.join(lows, "_class").select("digest", "low", "class_low"), "classes")
    return sk.drop("bands").join(placed, "digest", "left")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", percent: int = 80, width: int = WIDTH) -> DataFrame:
    """(id, n_shingles, component_id, kept) for each row: the classes of documents
    linked by 100 * intersection >= percent * union of their shingle sets. The
    smallest id of a class names it and stays."""
    cid = F.coalesce("class_low.id", "_id")
    return _classed(docs, id_col, text_col, percent, width).select(F.col("_id").alias(id_col), "n_shingles", cid.alias("component_id"), F.col("_id").eqNullSafe(cid).alias("kept"))


def drop_near_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", percent: int = 80, width: int = WIDTH) -> DataFrame:
    """One row of `docs` for each class, and every row without shingles."""
    rows = _classed(docs, id_col, text_col, percent, width).where("class_low is not null")
    stays = F.col("_id").eqNullSafe(F.col("class_low.id")) & (F.col("_sha") == F.col("class_low.sha"))
    rows = rows.groupBy("_id", "_sha").agg(F.max(stays).alias("_stays"), F.count("*").alias("_times"))
    named = materialise(rows.where("not _stays or _times > 1").select(F.col("_id").alias("_row_id"), F.lower(F.hex("_sha")).alias("_row_sha"), "_stays"), "near-rows")
    return keep_rows(docs, named.where("not _stays").drop("_stays"), named.where("_stays").drop("_stays"), id_col, text_col)
