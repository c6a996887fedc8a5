"""Near-duplicate classes by a join on MinHash signature coordinates.

Every distinct shingle set has (coordinate, value) pairs. A coordinate is the joint
minimum under ``hashes`` hash functions, so texts that share a passage rarely
collide in it. Two sets match if they collide in ``min_match`` coordinates, which a
link at the very threshold of similarity misses with a probability under ``miss``.

Prefix rule: values that one set alone has count for nothing, and a set with fewer
than ``min_match`` others is left out. The others are ordered by how many sets have
them, rare ones first, and all but the last ``min_match - 1`` are posted: two sets
that match meet in a list of what is posted. The values of a passage that very many
texts share are the frequent ones, so they are what is not posted.

Skip rule: lists whose members already belong to one class are not merged. Each set
first meets one head, the one that it shares most lists with; that gives clusters,
and the links that hold give classes, which are contracted. What is left are sets of
one cluster in different classes, which meet in blocks of ``BLOCK`` sets, and pairs
of lists that span clusters, which are dealt out by blocks of ``LIST`` members.

Wherever two sets meet, their collisions are counted on whole signatures, and only
pairs that match are confirmed on the full shingle sets; so no false link can occur.

Defined cases: null or blank texts have an empty set, a class of their own and
are kept; a text of fewer words than a shingle is one shingle; rows that repeat a
doc_id are one node of the link graph, and each row is returned; rows with a null
doc_id link with nothing, have a null class and are kept; columns other than
doc_id and text are not looked at.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tagscope.llm.scratch import Scratch

_MIX = np.uint64(0x9E3779B97F4A7C15)
_MIX2 = np.uint64(0xC2B2AE3D27D4EB4F)


@dataclass(frozen=True)
class NearDedup:
    """Width of a shingle in words, least similarity in percent, coordinates and hash functions of each."""

    shingle: int = 5
    percent: int = 80
    coords: int = 64
    hashes: int = 4
    miss: float = 2e-5

    @property
    def min_match(self) -> int:
        """Largest match count that a pair at the threshold falls below with probability ``miss`` at most."""
        p, below, matches = (self.percent / 100) ** self.hashes, 0.0, 0
        while True:
            below += math.comb(self.coords, matches) * p**matches * (1 - p) ** (self.coords - matches)
            if below > self.miss:
                return max(1, matches)
            matches += 1


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * _MIX
    x = (x ^ (x >> np.uint64(29))) * _MIX2
    return x ^ (x >> np.uint64(32))


def shingle_set(text: bytes | None, width: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the word n-grams of a UTF-8 text."""
    words = text.lower().split() if text else []
    if not words:
        return np.empty(0, np.uint64)
    hashes = np.fromiter(map(xxhash.xxh3_64_intdigest, words), np.uint64, len(words))
    width = min(width, len(words))
    count = len(words) - width + 1
    grams = np.full(count, np.uint64(width))
    for j in range(width):
        grams = _mixed(grams ^ hashes[j : j + count]) + np.uint64(j + 1)
    return np.unique(grams)


def _family(config: NearDedup) -> tuple[np.ndarray, np.ndarray]:
    draw, coords = np.random.default_rng(20240229), config.coords * config.hashes
    odd = draw.integers(0, 2**63, coords, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
    return odd[:, None], draw.integers(0, 2**63, coords, dtype=np.uint64)[:, None]


def signature(grams: np.ndarray, odd: np.ndarray, add: np.ndarray, hashes: int) -> np.ndarray:
    """One value for each coordinate, from the least hash under each of its functions."""
    best = np.full(len(odd), np.iinfo(np.uint64).max, np.uint64)
    for at in range(0, len(grams), 1024):
        block = grams[None, at : at + 1024] * odd
        block += add
        best = np.minimum(best, (block ^ (block >> np.uint64(31))).min(axis=1))
    parts, out = best.reshape(-1, hashes), np.zeros(len(odd) // hashes, np.uint64)
    for k in range(hashes):
        out = _mixed(out + parts[:, k])
    return out


def _texts(batch: pa.RecordBatch, step: int = 256) -> Iterator[tuple[list, list]]:
    for at in range(0, batch.num_rows, step):
        part = batch.slice(at, step)
        yield part.column(0).to_pylist(), part.column(1).cast(pa.binary()).to_pylist()


def _sketcher(config: NearDedup):
    schema = pa.schema([("doc_id", pa.int64()), ("n", pa.int64()), ("fp", pa.binary()), ("sig", pa.list_(pa.int64()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        odd, add = _family(config)
        for batch in batches:
            for ids, texts in _texts(batch):
                sizes, prints, signs = [], [], []
                for text in texts:
                    grams = shingle_set(text, config.shingle)
                    sizes.append(len(grams))
                    prints.append(xxhash.xxh3_128_digest(grams.tobytes()) if len(grams) else None)
                    signs.append(signature(grams, odd, add, config.hashes).view(np.int64) if len(grams) else None)
                yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(sizes, pa.int64()), pa.array(prints, pa.binary()), pa.array(signs, pa.list_(pa.int64()))], schema=schema)

    return run


_SHORT = 6  # bytes of a hash that travel


def _packed(grams: np.ndarray) -> bytes:
    return np.ascontiguousarray(grams.astype(">u8").view(np.uint8).reshape(-1, 8)[:, :_SHORT]).tobytes()


def _unpacked(data: bytes) -> np.ndarray:
    wide = np.zeros((len(data) // _SHORT, 8), np.uint8)
    wide[:, 8 - _SHORT :] = np.frombuffer(data, np.uint8).reshape(-1, _SHORT)
    return wide.view(">u8").reshape(-1)


_ROLE = "cell long, part int, inner boolean, class long, doc long, sig binary, grams binary"


def _actor(config: NearDedup):
    """From (doc, text, fp, sig, roles) the signature and the set of each document, once for each cell that it is compared in."""
    fields = (("cell", pa.int64()), ("part", pa.int32()), ("inner", pa.bool_()), ("class", pa.int64()), ("doc", pa.int64()), ("sig", pa.binary()), ("grams", pa.binary()))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 16):
                part = batch.slice(at, 16)
                rows = []
                texts = part.column(1).cast(pa.binary()).to_pylist()
                signs = part.column(3).flatten().to_numpy(zero_copy_only=False).reshape(-1, config.coords)
                for doc, text, fp, sig, roles in zip(part.column(0).to_pylist(), texts, part.column(2).to_pylist(), signs, part.column(4).to_pylist(), strict=True):
                    grams = shingle_set(text, config.shingle)
                    if xxhash.xxh3_128_digest(grams.tobytes()) != fp:
                        continue  # another text of the same id
                    data, sign = _packed(grams), sig.astype("<i8").tobytes()
                    rows += [(r["cell"], r["part"], r["inner"], r["class"], doc, sign, data) for r in roles]
                yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], kind) for k, (_, kind) in enumerate(fields)], names=[name for name, _ in fields])

    return run


def _judge(config: NearDedup):
    """Rows sorted by (cell, part); gives the pairs of different classes that match and hold.

    Part 0 is kept while the cell lasts, part 1 streams by and meets it; in an inner cell
    each row of part 0 also meets those before it. A row's collisions with all that is kept
    are counted at once.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cell, held, signs = None, [], np.empty((0, config.coords), np.int64)
        for batch in batches:
            found = []
            for at in range(0, batch.num_rows, 256):
                for row in batch.slice(at, 256).to_pylist():
                    if row["cell"] != cell:
                        cell, held = row["cell"], []
                    sign, grams = np.frombuffer(row["sig"], "<i8"), _unpacked(row["grams"])
                    size = len(grams)
                    if (row["part"] or row["inner"]) and held:
                        for k in np.flatnonzero((signs[: len(held)] == sign).sum(axis=1) >= config.min_match).tolist():
                            doc, own, of = held[k]
                            if of == row["class"] or min(size, len(own)) * 100 < max(size, len(own)) * config.percent:
                                continue
                            merged = np.concatenate((grams, own))
                            merged.sort()
                            common = int((merged[1:] == merged[:-1]).sum())
                            if common * 100 >= (size + len(own) - common) * config.percent:
                                found.append((doc, row["doc"]))
                    if not row["part"]:
                        if len(held) == len(signs):
                            signs = np.concatenate([signs, np.empty((max(16, len(signs)), config.coords), np.int64)])
                        signs[len(held)] = sign
                        held.append((row["doc"], grams, row["class"]))
            yield pa.RecordBatch.from_arrays([pa.array([f[0] for f in found], pa.int64()), pa.array([f[1] for f in found], pa.int64())], names=["a", "b"])

    return run


#: Bits of the filter that keeps texts of no concern out of the exchange; a constant, however many documents there are.
_FILTER_BITS = 1 << 23


def _only(source: DataFrame, docs: DataFrame) -> DataFrame:
    """``source`` without most rows that are not in ``docs`` (doc): a bit set of fixed size lets too many through, never too few."""
    bit = F.pmod(F.xxhash64("doc"), F.lit(_FILTER_BITS))
    words = docs.select(F.shiftright(bit, 6).alias("w"), F.expr(f"shiftleft(1L, cast(pmod(xxhash64(doc), {_FILTER_BITS}) & 63 as int))").alias("b")).groupBy("w").agg(F.bit_or("b").alias("b")).collect()  # _FILTER_BITS / 64 rows at most
    bits = np.zeros(_FILTER_BITS // 64, np.int64)
    for word, value in words:
        bits[word] = value
    held = docs.sparkSession.sparkContext.broadcast(bits)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = batch.column(2).to_numpy(zero_copy_only=False)
            keep = held.value[at >> 6] >> (at & 63) & 1 == 1
            yield batch.filter(pa.array(keep)).select(["doc_id", "text"])

    known = source.where("doc_id is not null").select("doc_id", "text", F.pmod(F.xxhash64("doc_id"), F.lit(_FILTER_BITS)).alias("at"))
    return known.mapInArrow(run, "doc_id long, text string")


#: Sets in a block, and members that one copy of a head's set is compared with; members of a list that meet in one task.
BLOCK, LIST = 256, 1024


def _role(cell: list, part, inner, of) -> Column:
    return F.struct(F.xxhash64(*cell).alias("cell"), F.lit(part).cast("int").alias("part") if isinstance(part, int) else part.cast("int").alias("part"), (F.lit(inner) if isinstance(inner, bool) else inner).alias("inner"), of.alias("class")).alias("role")


def _paired(pairs: DataFrame) -> DataFrame:
    """(doc, role) for pairs (doc_a, doc_b): members meet their head, whose set is copied for each BLOCK of them."""
    crowds = pairs.groupBy("doc_a").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("crowds"))
    copies = crowds.select(F.col("doc_a").alias("doc"), F.explode(F.sequence(F.lit(0), F.col("crowds") - 1)).alias("salt"))
    heads = copies.select("doc", _role([F.lit("head"), F.col("doc"), F.col("salt")], 0, False, F.col("doc")))
    salt = F.pmod(F.xxhash64("doc_b"), F.col("crowds")).cast("int")
    return heads.union(pairs.join(crowds, "doc_a").select(F.col("doc_b").alias("doc"), _role([F.lit("head"), F.col("doc_a"), salt], 1, False, F.col("doc_b"))))


def _blocks(members: DataFrame) -> DataFrame:
    """(doc, role) for (doc, cluster, class): all pairs of different classes of a cluster meet in one cell.

    The cluster's largest class is the crowd; the others are dealt to blocks that meet each
    other and each block of the crowd. A cluster of one class has no cells.
    """
    sizes = members.groupBy("cluster", "class").agg(F.count("*").alias("n"))
    shape = sizes.groupBy("cluster").agg(F.max(F.struct("n", "class")).alias("crowd"), F.sum("n").alias("all"), F.count("*").alias("classes")).where("classes > 1")
    blocks = lambda n: F.ceil(n / BLOCK).cast("int")
    dealt = members.join(shape.select("cluster", F.col("crowd.class").alias("main"), blocks(F.col("crowd.n")).alias("g_main"), blocks(F.col("all") - F.col("crowd.n")).alias("g")), "cluster")
    own = F.pmod(F.xxhash64("doc"), F.when(F.col("class") == F.col("main"), F.col("g_main")).otherwise(F.col("g"))).cast("int")
    dealt = dealt.withColumn("own", own)
    name = F.col("cluster")
    each = lambda g: F.explode(F.sequence(F.lit(0), F.col(g) - 1)).alias("j")
    others = dealt.where(F.col("class") != F.col("main"))
    square = others.select("doc", "class", "cluster", "own", each("g")).select("doc", _role([F.lit("square"), name, F.least("own", "j"), F.greatest("own", "j")], (F.col("own") > F.col("j")).cast("int"), F.col("own") == F.col("j"), F.col("class")))
    beside = others.select("doc", "class", "cluster", "own", each("g_main")).select("doc", _role([F.lit("crowd"), name, F.col("own"), F.col("j")], 0, False, F.col("class")))
    crowd = dealt.where(F.col("class") == F.col("main")).select("doc", "class", "cluster", "own", each("g")).select("doc", _role([F.lit("crowd"), name, F.col("j"), F.col("own")], 1, False, F.col("class")))
    return square.union(beside).union(crowd)


def _links(parts: DataFrame, source: DataFrame, reps: DataFrame, config: NearDedup, scratch: Scratch) -> DataFrame:
    """The links (a, b) among documents that meet in cells; sets are made from the texts of the documents concerned."""
    roles = scratch.cut(parts.groupBy("doc").agg(F.collect_list("role").alias("roles")).join(reps.select("doc", "fp", "sig"), "doc"))
    acting = _only(source, roles).join(roles, F.col("doc_id") == F.col("doc")).select("doc", "text", "fp", "sig", "roles").mapInArrow(_actor(config), _ROLE)
    met = acting.repartition("cell").sortWithinPartitions("cell", "part")
    return scratch.cut(met.mapInArrow(_judge(config), "a long, b long"))


def connected(edges: DataFrame, scratch: Scratch) -> DataFrame:
    """Smallest reachable node of each node that has an edge: (node, root).

    Alternating large-star and small-star steps over the edge table (a > b): joins
    and partial aggregates only, a number of rounds logarithmic in path length.
    """
    pairs = scratch.cut(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct())
    mark = None
    while True:
        now = pairs.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if now == mark or not now[0]:
            return pairs.select(F.col("a").alias("node"), F.col("b").alias("root"))
        mark = now
        both = pairs.select(F.col("a").alias("u"), F.col("b").alias("v")).union(pairs.select("b", "a"))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("a"), F.col("m").alias("b")).distinct()
        lowest = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(lowest, "a").select(F.explode(F.array(F.struct("a", F.col("m").alias("b")), F.struct(F.col("b").alias("a"), F.col("m").alias("b")))).alias("e")).select("e.a", "e.b").where("a <> b").distinct()
        following = scratch.cut(small)
        scratch.drop(pairs)
        pairs = following


def near_duplicates(docs: DataFrame, config: NearDedup = NearDedup()) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept): classes of texts linked at the threshold."""
    spark = docs.sparkSession
    scratch = Scratch(spark, "near-dedup")
    source = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    sketches = scratch.cut(source.mapInArrow(_sketcher(config), "doc_id long, n long, fp binary, sig array<long>"))
    groups = sketches.where("n > 0 and doc_id is not null").groupBy("fp").agg(F.min(F.struct("doc_id", "n", "sig")).alias("r"))
    reps = scratch.cut(groups.select("fp", F.col("r.doc_id").alias("doc"), "r.n", "r.sig"))

    coordinates = reps.select("doc", F.posexplode("sig").alias("at", "value")).select("doc", F.xxhash64("at", "value").alias("token"))
    shared = coordinates.groupBy("token").agg(F.count("*").alias("df")).where("df > 1")
    held = coordinates.join(shared, "token").groupBy("doc").agg(F.sort_array(F.collect_list(F.struct("df", "token"))).alias("tokens"))
    prefix = F.slice("tokens", F.lit(1), F.size("tokens") - (config.min_match - 1))
    posts = scratch.cut(held.where(F.size("tokens") >= config.min_match).select("doc", F.explode(prefix).alias("t")).select("doc", "t.token"))

    labels = _linked(source, reps, posts, config, scratch)
    roots = reps.select("fp", "doc").join(labels, F.col("doc") == F.col("node"), "left").select("fp", F.coalesce("root", "doc").alias("root"))
    # a doc_id on several rows can belong to several sets: those sets are linked through it
    twice = sketches.where("n > 0 and doc_id is not null").groupBy("doc_id").agg(F.min("fp").alias("lo"), F.max("fp").alias("hi")).where("lo <> hi").select("doc_id")
    if not twice.isEmpty():
        bridge = sketches.where("n > 0").join(twice, "doc_id").join(roots, "fp").select(F.col("doc_id").alias("a"), F.col("root").alias("b"))
        again = connected(bridge.union(roots.join(reps, "fp").select("doc", "root")), scratch).withColumnRenamed("root", "lower")
        roots = roots.join(again, F.col("root") == F.col("node"), "left").select("fp", F.coalesce("lower", "root").alias("root"))
    found = sketches.select("doc_id", "n", "fp").join(roots, "fp", "left")
    return found.select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("doc_id").isNotNull(), F.coalesce("root", "doc_id")).alias("component_id")).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def _linked(source: DataFrame, reps: DataFrame, posts: DataFrame, config: NearDedup, scratch: Scratch) -> DataFrame:
    """(node, root) of the representatives that have a link."""

    def side(table: DataFrame, name: str) -> DataFrame:
        return table.select(*[F.col(c).alias(f"{c}_{name}") for c in table.columns])

    heads = posts.groupBy("token").agg(F.min("doc").alias("doc_a"))
    shared = posts.join(heads, "token").where("doc <> doc_a").groupBy("doc_a", F.col("doc").alias("doc_b")).agg(F.count("*").alias("lists"))
    best = shared.groupBy("doc_b").agg(F.max(F.struct("lists", (-F.col("doc_a")).alias("head"))).alias("h"))
    pairs = scratch.cut(best.select((-F.col("h.head")).alias("doc_a"), "doc_b"))
    if pairs.isEmpty() and shared.isEmpty():
        return scratch.spark.createDataFrame([], "node long, root long")
    clusters = connected(pairs.select(F.col("doc_a").alias("a"), F.col("doc_b").alias("b")), scratch)
    first = _links(_paired(pairs), source, reps, config, scratch)
    classes = connected(first, scratch).select("node", F.col("root").alias("class"))
    placed = posts.select("doc").distinct().join(clusters.select(F.col("node").alias("doc"), F.col("root").alias("cluster")), "doc", "left").join(classes.withColumnRenamed("node", "doc"), "doc", "left")
    # the head of a cluster has no row of its own among the nodes
    members = scratch.cut(placed.select("doc", F.coalesce("cluster", "doc").alias("cluster"), F.coalesce("class", "doc").alias("class")))
    state = posts.join(members, "doc")
    mixed = state.groupBy("token").agg(F.min("cluster").alias("lo"), F.max("cluster").alias("hi"), F.ceil(F.count("*") / LIST).cast("int").alias("groups")).where("lo < hi").select("token", "groups")
    open_lists = state.join(mixed, "token").join(reps.select("doc", "n"), "doc")
    # a long list is dealt to groups that meet two by two, each pair of groups by itself
    own = F.pmod(F.xxhash64("doc"), F.col("groups")).cast("int")
    dealt = open_lists.withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("groups") - 1)))
    cells = dealt.select("token", F.least("own", "other").alias("low"), F.greatest("own", "other").alias("high"), "own", "doc", "n", "cluster", "class")
    a, b = side(cells, "a"), side(cells, "b")
    same = (F.col("token_a") == F.col("token_b")) & (F.col("low_a") == F.col("low_b")) & (F.col("high_a") == F.col("high_b"))
    once = F.when(F.col("low_a") == F.col("high_a"), F.col("cluster_a") < F.col("cluster_b")).otherwise((F.col("own_a") < F.col("own_b")) & (F.col("cluster_a") != F.col("cluster_b")))
    sized = F.least("n_a", "n_b") * 100 >= F.greatest("n_a", "n_b") * config.percent
    across = a.join(b, same & once & (F.col("class_a") != F.col("class_b")) & sized)
    met = across.select(F.least("doc_a", "doc_b").alias("doc_a"), F.greatest("doc_a", "doc_b").alias("doc_b")).distinct()
    second = _links(_blocks(members).union(_paired(scratch.cut(met))), source, reps, config, scratch)
    return connected(first.union(second), scratch)


def drop_near_duplicates(docs: DataFrame, config: NearDedup = NearDedup()) -> DataFrame:
    """The rows of ``docs`` that stay: one of each class, and whatever links with nothing."""
    verdict = near_duplicates(docs, config).where("not kept").select(F.col("doc_id").alias("_gone")).distinct()
    # written, so that the planner knows its size: it is broadcast where it is small, and texts stay where they are
    gone = Scratch(docs.sparkSession, "near-dedup").cut(verdict)
    return docs.join(gone, F.col("doc_id").cast("long") == F.col("_gone"), "left_anti")
