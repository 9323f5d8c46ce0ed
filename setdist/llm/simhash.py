"""SimHash near duplicates. Candidates come from pigeonring chains: of segments round a ring, some
run of neighbours differs within its proportional share of the budget at every length."""

from __future__ import annotations

from itertools import chain, combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from setdist.llm.common import id_and_text, salted_pair
from setdist.llm.components import components
from setdist.runtime import Scratch, ship_package

SHINGLE, SEED, DISTANCE = 4, 42, 4
#: Rows of a bucket that a task links at most.
MOST = 1 << 16


def majority(hashes: np.ndarray) -> int:
    """The bits that more than half of the 64-bit hashes have; 0 of none."""
    votes = np.unpackbits(hashes.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(votes * 2 > len(hashes), bitorder="little").view("<u8")[0])


def fingerprint(text: bytes, shingle: int = SHINGLE) -> int:
    """Of UTF-8 bytes: A-Z lower-cased, words between ASCII white space, XXH64 of each shingle of
    words; a bit is set if more than half of the hashes have it. No words: 0."""
    import xxhash

    words = text.lower().split()
    n = len(words)
    if not n:
        return 0
    joined, digest = b" ".join(words), xxhash.xxh64_intdigest
    if n <= shingle:
        return digest(joined, SEED)
    sizes = np.fromiter(map(len, words), np.int64, n)
    ends = np.cumsum(sizes + 1) - 1
    starts = (ends - sizes)[: n - shingle + 1].tolist()
    ends, votes, m = ends[shingle - 1 :].tolist(), np.zeros(64, np.int64), n - shingle + 1
    for k in range(0, m, 1 << 14):
        hashes = np.array([digest(joined[a:b], SEED) for a, b in zip(starts[k : k + (1 << 14)], ends[k : k + (1 << 14)], strict=True)], dtype="<u8")
        votes += np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(votes * 2 > m, bitorder="little").view("<u8")[0])


def _fingerprinted(shingle: int):
    def run(batches):
        for batch in batches:
            for k in range(0, batch.num_rows, 1024):
                part = batch.slice(k, 1024)
                got = np.array([fingerprint(x, shingle) for x in part.column(1).to_pylist()], dtype=np.uint64).view(np.int64)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(got)], names=["doc_id", "fp"])

    return run


def fingerprints(docs: DataFrame, shingle: int = SHINGLE) -> DataFrame:
    """doc_id and fp (the 64 bits as a long) of every whole text; a null text counts as empty."""
    ship_package(docs.sparkSession)
    rows = id_and_text(docs).select("doc_id", F.col("text").cast("binary").alias("text"))
    return rows.mapInArrow(_fingerprinted(shingle), "doc_id long, fp long")


def _signed(bits: int) -> int:
    return bits - (1 << 64) if bits >> 63 else bits


class Ring:
    """64 bits as distance + 1 segments round a ring. By the pigeonring principle two fingerprints
    within `distance` have a segment from which each run of l segments differs in
    floor(l * distance / segments) bits at most; the first segment is then equal and the second
    differs in one bit at most, which makes the join key."""

    def __init__(self, distance: int = DISTANCE):
        if not 1 <= distance <= 12:
            raise ValueError("the distance must be 1 to 12")
        self.distance, self.n = distance, distance + 1
        cuts = [64 * i // self.n for i in range(self.n + 1)]
        self.parts = list(zip(cuts, (b - a for a, b in zip(cuts, cuts[1:], strict=False)), strict=False))

    def mask(self, start: int, run: int) -> int:
        bits = 0
        for j in range(run):
            at, width = self.parts[(start + j) % self.n]
            bits |= ((1 << width) - 1) << at
        return _signed(bits)

    def flips(self, start: int) -> list[int]:
        """What a probe's key may differ by: nothing, or one bit of the second segment."""
        if 2 * self.distance // self.n < 1:
            return [0]
        at, width = self.parts[(start + 1) % self.n]
        return [0, *(_signed(1 << (at + k)) for k in range(width))]

    def keys(self, fp: Column, probe: bool) -> Column:
        """A long for each ring position and, for a probe, each flip: the bits of its two segments,
        mixed with the position. Keys of two positions may meet by chance; the chain decides."""
        out = []
        for i in range(self.n):
            two = fp.bitwiseAND(F.lit(self.mask(i, 2)).cast("long"))
            mark = (i + 1) * 0x9E3779B97F4A7C15 & ((1 << 64) - 1)
            for flip in self.flips(i) if probe else [0]:
                out.append(two.bitwiseXOR(F.lit(_signed(mark ^ flip & ((1 << 64) - 1))).cast("long")))
        return F.array(*out)

    def chained(self, differ: Column) -> Column:
        """Whether some segment starts a chain every run of which keeps its budget; `differ`: XOR of the
        two fingerprints. The budget of the run round the whole ring is the full Hamming check."""
        out = F.lit(False)
        for i in range(self.n):
            runs = F.lit(True)
            for run in range(1, self.n + 1):
                runs = runs & (F.bit_count(differ.bitwiseAND(F.lit(self.mask(i, run)).cast("long"))) <= run * self.distance // self.n)
            out = out | runs
        return out


def _forests(distance: int):
    """Of the fingerprints of each bucket, links enough for its components: what is linked to one that was reached is taken out,
    so a dense group costs few comparisons and a link a member. Rows (k, b, lo) come in the order of k."""

    def forest(at: np.uint64, fps: np.ndarray, a: list[np.ndarray], b: list[np.ndarray]) -> None:
        fps, queue = np.unique(fps[fps != at]), [at]
        while len(fps):
            if not queue:
                queue, fps = [fps[0]], fps[1:]
            at = queue.pop()
            near = np.bitwise_count(fps ^ at) <= distance
            if near.any():
                found, fps = fps[near], fps[~near]
                a.append(np.full(len(found), at))
                b.append(found)
                queue.extend(found)

    def run(batches):
        held = [np.empty(0, np.int64)] * 3
        for batch in chain(batches, [None]):
            if batch is not None:
                held = [np.concatenate([x, c.to_numpy()]) for x, c in zip(held, batch.columns, strict=True)]
            k, fps, lo = held[0], held[1].view(np.uint64), held[2].view(np.uint64)
            starts = np.flatnonzero(np.diff(k, prepend=k[:1] - 1)) if len(k) else np.empty(0, np.int64)
            ends = np.append(starts[1:], len(k)) if batch is None else starts[1:]
            a, b = [], []
            for i, j in zip(starts.tolist(), ends.tolist(), strict=False):
                forest(lo[i], fps[i:j], a, b)
            if len(ends):
                held = [x[ends[-1] :] for x in held]
            if a:
                x, y = np.concatenate(a).view(np.int64), np.concatenate(b).view(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(np.minimum(x, y)), pa.array(np.maximum(x, y))], names=["a", "b"])

    return run


def _ball(fp: Column, radius: int) -> Column:
    """All that differ from `fp` in `radius` bits at most."""
    masks = [sum(1 << i for i in c) for r in range(radius + 1) for c in combinations(range(64), r)]
    return F.transform(F.array(*(F.lit(_signed(m)) for m in masks)), lambda m: fp.bitwiseXOR(m))


def _balls(crowd: DataFrame, distance: int) -> DataFrame:
    """(a, b): links with the components of all pairs of the fingerprints `a` within `distance`. Two of them are if a ball of half
    the distance round one meets the ball of the other half round the other, so rows grow with the fingerprints only."""
    half = distance // 2
    reached = crowd.select("a", F.explode(_ball(F.col("a"), half)).alias("c"))
    least = reached.groupBy("c").agg(F.min("a").alias("lo"), F.max("a").alias("hi")).filter("lo <> hi")
    return reached.join(least.select("c", "lo"), "c").filter("a <> lo").select(F.col("lo").alias("a"), F.col("a").alias("b")).distinct()


def links(unique: DataFrame, scratch: Scratch, distance: int = DISTANCE, most: int = MOST) -> DataFrame:
    """(a, b), a < b: pairs of the distinct fingerprints `fp` of `unique` within `distance`, enough of them for the
    components of all: those of a dense group are not all listed.

    The probes of a bucket of one member meet it. The rows of any other are linked in a task, each by what is not yet reached,
    and those of one with over `most` rows by balls. So no row meets more rows for being in a large group."""
    ring = Ring(distance)
    ship_package(unique.sparkSession)
    members = unique.select(F.col("fp").alias("a"), F.explode(ring.keys(F.col("fp"), False)).alias("k"))
    probes = unique.select(F.col("fp").alias("b"), F.explode(ring.keys(F.col("fp"), True)).alias("k"))
    # probes are larger by far than the table they are made of, by whose size Spark would judge
    spans = members.groupBy("k").agg(F.min("a").alias("lo"), F.max("a").alias("hi"))
    met = probes.hint("merge").join(spans.hint("merge"), "k").filter("lo <> hi or lo <> b").select("k", "b", "lo", (F.col("lo") < F.col("hi")).alias("many"))
    met = scratch.put(met, "ringmet")
    found = met.filter("not many").filter(ring.chained(F.col("lo").bitwiseXOR(F.col("b")))).select(F.least("lo", "b").alias("a"), F.greatest("lo", "b").alias("b"))
    rows = met.filter("many").select("k", "b", "lo")
    # an odd distance has no two equal halves; its large buckets stay in a task
    large = scratch.put(rows.groupBy("k").agg(F.count("*").alias("n")).filter(F.col("n") > most).select("k"), "ringlarge") if distance % 2 == 0 else None
    if large is not None and not large.isEmpty():
        found = found.unionByName(_balls(rows.join(large, "k", "left_semi").select(F.col("b").alias("a")).distinct(), distance))
        rows = rows.join(large, "k", "left_anti").select("k", "b", "lo")
    dealt = rows.repartition(F.col("k")).sortWithinPartitions("k")
    found = found.unionByName(dealt.mapInArrow(_forests(distance), "a long, b long"))
    found = scratch.put(found.distinct(), "links")
    scratch.drop("ringmet")
    return found


def named_components(unique: DataFrame, edges: DataFrame, scratch: Scratch, key: str, name: str) -> DataFrame:
    """(key, n, name): of each node of `unique` (key, n, name) that has links or copies, the least name of its component."""
    roots = scratch.put(components(edges, scratch), "roots").withColumnRenamed("node", "_at")
    rooted = unique.join(roots, unique[key] == roots["_at"]).select(key, "root", name, "n")
    least = scratch.put(rooted.groupBy("root").agg(F.min(name).alias(name)), "least")
    linked = rooted.drop(name).join(least, "root").select(key, name, "n")
    copies = unique.join(roots, unique[key] == roots["_at"], "left_anti").filter("n > 1").select(key, name, "n")
    return scratch.put(linked.unionByName(copies), "groups")


def near_duplicates(docs: DataFrame, shingle: int = SHINGLE, distance: int = DISTANCE) -> DataFrame:
    """Per row: doc_id, fingerprint (16 lowercase hex digits), component_id (the smallest doc_id
    reachable by links of `distance` or fewer differing bits, itself included).

    Null texts count as empty; texts without words have fingerprint 0, linked like any other. Equal
    fingerprints are one node, so copies cost a row, and links are sought between distinct ones.
    Repeated rows get the same answer; a null doc_id is reached but never names a component unless
    all are null. Other columns are not read."""
    spark, scratch = docs.sparkSession, Scratch(docs.sparkSession, "simhash")
    prints = scratch.put(fingerprints(docs, shingle), "prints")
    unique = scratch.put(prints.groupBy("fp").agg(F.min("doc_id").alias("component_id"), F.count("*").alias("n")), "unique")
    edges = links(unique, scratch, distance)
    groups = named_components(unique, edges, scratch, "fp", "component_id")
    left, right = salted_pair(prints, groups, "fp", "n", prints.count())
    joined = left.join(right, ["fp", "salt"], "left")
    return joined.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), F.coalesce("component_id", "doc_id").alias("component_id"))
