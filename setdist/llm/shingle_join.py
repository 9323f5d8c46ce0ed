"""Near duplicates by SimHash where links are decided by the Jaccard similarity of word shingles.

SimHash links by pigeonring come first and gather most groups. A fingerprint of 64 bits can't find the rest: at a
similarity of 0.8 two texts differ in 10 bits on average and 18 at times, and a pigeonring budget of 12 lets 1 pair
in 13 of all through. So what shares one of its rarest shingles is compared as well; whole sets decide."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, GroupedData
from pyspark.sql import functions as F

from setdist.llm.common import id_and_text, salted_pair
from setdist.llm.components import bucket_links
from setdist.llm.exact_dedup import content_hash
from setdist.llm.simhash import DISTANCE, SEED, links, majority, named_components
from setdist.runtime import Scratch, ship_package, shuffle_files_dropped

#: Words of a shingle, and the least similarity as a fraction of whole numbers.
SHINGLE, SIMILARITY = 5, (4, 5)
#: Documents that shingles are counted in at most, and the most frequent shingles that are put last. They
#: set the order only: it makes the join fast and takes no pair away.
COUNTED_DOCS, FREQUENT = 100_000, 1 << 17
#: Rows of two numbers and a hash at most, up to which sets asked for, pairs or rows to remove are broadcast: 64 MB or
#: so; beyond, texts and sets are shuffled.
ASKED = 1_000_000
#: Members of a crowded bucket that a task compares with as many others at once, and the hashes of their sets at most.
TILE, SPAN = 1024, 1 << 20


def shingles(text: bytes, shingle: int = SHINGLE) -> np.ndarray:
    """The distinct XXH64 of the shingles, ascending; words are those of simhash.fingerprint(). Fewer
    words than a shingle has are one shingle, no words are none."""
    import xxhash

    words, digest = text.lower().split(), xxhash.xxh64_intdigest
    if not words:
        return np.empty(0, np.int64)
    hashes = (digest(b" ".join(words[k : k + shingle]), SEED) for k in range(max(1, len(words) - shingle + 1)))
    return np.unique(np.fromiter(hashes, np.uint64)).view(np.int64)


def _arrays(sets: list[np.ndarray]) -> pa.Array:
    ends = np.cumsum([0, *map(len, sets)], dtype=np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([np.empty(0, np.int64), *sets])))


def _texts(batches, at: int):
    for batch in batches:
        for k in range(0, batch.num_rows, 256):
            part = batch.slice(k, 256)
            yield part, part.column(at).to_pylist()


def _sets(shingle: int):
    def run(batches):
        for part, texts in _texts(batches, 1):
            yield pa.RecordBatch.from_arrays([part.column(0), _arrays([shingles(x, shingle) for x in texts])], names=["node", "s"])

    return run


def _parities(s: np.ndarray, bits: int = 256) -> np.ndarray:
    """`bits` (a power of 2) in numbers of 64, each the parity of the hashes that fall on it. Two sets differ in at least as many
    hashes as these differ in bits. The two halves, XORed, are the parities of half as many bits."""
    return np.packbits((np.bincount(s.view(np.int64) & (bits - 1), minlength=bits) & 1).astype(np.uint8)).view(np.int64)


def _wide(s: np.ndarray) -> np.ndarray:
    """Parities of at least as many bits as the set has hashes, so that they tell large sets apart too."""
    return _parities(s, max(256, 1 << (len(s) - 1).bit_length()))


def _differ(a: Column, b: Column) -> Column:
    """The bits in which two wide parities differ, those of more bits halved once; more than that is left as it is (null)."""
    mid = lambda x: F.shiftright(F.size(x), 1)
    half = lambda x: F.zip_with(F.slice(x, F.lit(1), mid(x)), F.slice(x, mid(x) + 1, mid(x)), lambda u, v: u.bitwiseXOR(v))
    x, y = F.when(F.size(a) > F.size(b), half(a)).otherwise(a), F.when(F.size(b) > F.size(a), half(b)).otherwise(b)
    bits = F.aggregate(F.zip_with(x, y, lambda u, v: F.bit_count(u.bitwiseXOR(v))), F.lit(0), lambda n, m: n + m)
    return F.when(F.size(x) == F.size(y), bits)


def _prefixes(shingle: int, num: int, den: int, frequent: np.ndarray, times: np.ndarray):
    """`frequent`: ascending hashes, with how often each was counted."""

    def prefix(s: np.ndarray) -> np.ndarray:
        weight = np.zeros(len(s), np.int64)
        if len(frequent):
            at = np.minimum(np.searchsorted(frequent, s), len(frequent) - 1)
            weight = np.where(frequent[at] == s, times[at], 0)
        return s[np.lexsort((s, weight))][: len(s) - -(-num * len(s) // den) + 1]

    def run(batches):
        import xxhash

        for part, texts in _texts(batches, 2):
            sets = [shingles(x, shingle) for x in texts]
            fp = np.array([majority(s.view(np.uint64)) for s in sets], np.uint64).view(np.int64)
            node = np.array([xxhash.xxh3_64_intdigest(s.tobytes()) for s in sets], np.uint64).view(np.int64)
            size = pa.array([len(s) for s in sets], pa.int64())
            yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(node), pa.array(fp), size, _arrays([_parities(s) for s in sets]), _arrays([_wide(s) for s in sets]), _arrays([prefix(s) if len(s) else s for s in sets])], names=["doc_id", "key", "node", "fp", "size", "bits", "wide", "prefix"])

    return run


def _columns(rows: pa.Table, *names: str) -> list[np.ndarray]:
    return [rows.column(c).to_numpy() for c in names]


def _lists(column: pa.ChunkedArray) -> list[np.ndarray]:
    whole = column.combine_chunks()
    ends = whole.value_lengths().to_numpy().cumsum()
    return np.split(whole.flatten().to_numpy(), ends[:-1])


def _met(num: int, den: int):
    """The members of two blocks of a bucket that sizes, the room after the bucket's shingle and parities let meet one
    of another component; parities of more bits are halved. So a block's members come out once at most, not its pairs."""

    def folded(bits: np.ndarray, words: int) -> np.ndarray:
        while bits.shape[1] > words:
            bits = bits[:, : bits.shape[1] // 2] ^ bits[:, bits.shape[1] // 2 :]
        return bits

    def run(rows: pa.Table) -> pa.Table:
        other, size, pos, block, ti, tj = _columns(rows, "other", "size", "pos", "block", "ti", "tj")
        lists = _lists(rows.column("bits"))
        words, found = np.array([len(x) for x in lists]), np.zeros(len(lists), bool)
        sides = [{w: np.flatnonzero((block == t) & (words == w)) for w in np.unique(words)} for t in (ti[0], tj[0])]
        parities = [{w: np.stack([lists[i] for i in at]).view(np.uint64) if len(at) else None for w, at in side.items()} for side in sides]
        for v, w in [(v, w) for v in sides[0] for w in sides[1] if len(sides[0][v]) and len(sides[1][w])]:
            right, least = sides[1][w], min(v, w)
            b = folded(parities[1][w], least)
            step = max(1, (1 << 19) // (len(right) * least))
            for k in range(0, len(sides[0][v]), step):
                i = sides[0][v][k : k + step]
                x, y = size[i][:, None], size[right][None]
                fit = (other[i][:, None] != other[right][None]) & (den * np.minimum(x, y) >= num * np.maximum(x, y))
                fit &= (num + den) * np.minimum(x - pos[i][:, None], y - pos[right][None]) >= num * (x + y)
                if fit.any():
                    a = folded(parities[0][v][k : k + step], least)
                    fit &= (num + den) * np.bitwise_count(a[:, None] ^ b[None]).sum(-1, dtype=np.int64) <= (den - num) * (x + y)
                    found[i[fit.any(1)]] = found[right[fit.any(0)]] = True
        return rows.select(["k", "a", "other", "size", "pos"]).filter(pa.array(found))

    return run


def _tiled(num: int, den: int):
    """The first look at a crowded bucket, by parities of one width: a member brings nothing that grows with its text."""
    return _met(num, den)


def _linked(num: int, den: int):
    """Of two blocks of a bucket's members with their whole sets, links enough for the components of all pairs between the
    blocks: members of a component that was reached are taken out, so there are fewer links than components."""

    def run(rows: pa.Table) -> pa.Table:
        rows = rows.sort_by("a")
        node, other, size, block, ti, tj = _columns(rows, "a", "other", "size", "block", "ti", "tj")
        sets = _lists(rows.column("s"))
        bits = max(256, 1 << (4 * int(size.max()) - 1).bit_length())
        parities = np.stack([_parities(s, bits) for s in sets]).view(np.uint64)
        values, codes = np.unique(np.concatenate(sets), return_inverse=True)
        codes, mark = np.split(codes, size.cumsum()[:-1]), np.zeros(len(values), bool)
        _, own = np.unique(other, return_inverse=True)
        with_it = np.split(np.argsort(own, kind="stable"), np.bincount(own).cumsum()[:-1])
        left, across, a, b = np.ones(len(node), bool), ti[0] != tj[0], [], []
        for start in range(len(node)):
            if not left[start]:
                continue
            queue = with_it[own[start]].tolist()
            left[queue] = False
            while queue:
                at = queue.pop()
                y = np.flatnonzero(left & (block != block[at]) if across else left)
                y = y[den * np.minimum(size[y], size[at]) >= num * np.maximum(size[y], size[at])]
                y = y[(num + den) * np.bitwise_count(parities[y] ^ parities[at]).sum(-1, dtype=np.int64) <= (den - num) * (size[y] + size[at])]
                mark[codes[at]] = True
                for i in y.tolist():
                    if left[i] and (num + den) * np.count_nonzero(mark[codes[i]]) >= num * (size[i] + size[at]):
                        a.append(node[at])
                        b.append(node[i])
                        left[with_it[own[i]]] = False
                        queue.extend(with_it[own[i]].tolist())
                mark[codes[at]] = False
        a, b = np.array(a, np.int64), np.array(b, np.int64)
        return pa.table({"a": np.minimum(a, b), "b": np.maximum(a, b)})

    return run


def _frequent(rows: DataFrame, shingle: int) -> tuple[np.ndarray, np.ndarray]:
    total = rows.count()
    some = rows if total <= COUNTED_DOCS else rows.filter(F.pmod(F.xxhash64("doc_id", "key"), F.lit(total)) < COUNTED_DOCS)
    sets = some.select(F.lit(0).cast("long").alias("node"), "text").mapInArrow(_sets(shingle), "node long, s array<long>")
    counted = sets.select(F.explode("s").alias("h")).groupBy("h").count().filter("count > 2")
    # FREQUENT rows at most
    with shuffle_files_dropped(rows.sparkSession):
        got = counted.orderBy(F.desc("count"), "h").limit(FREQUENT).toArrow()
    h, times = got.column("h").to_numpy(), got.column("count").to_numpy()
    order = np.argsort(h)
    return h[order], times[order]


def similar(docs: DataFrame, shingle: int = SHINGLE, similarity: tuple[int, int] = SIMILARITY, distance: int = DISTANCE) -> DataFrame:
    """Per row: doc_id, key (the MD5 of the text), component_id and component_key (those of the row that names the
    component: the smallest doc_id reachable by links of `similarity` or more, then the smallest key).

    Equal sets of shingles are one node, a null text counts as empty, and texts without words are equal. A
    null doc_id is reached but never names a component unless all are null. Every link counts: two sets
    so alike share `similarity` of the larger one, so the first of their common shingles, in any one order,
    lies among the first size - ceil(similarity * size) + 1 of both. Shingles and sets are told apart by
    64-bit hashes. Groups of near copies cost a comparison a member, not one a pair (bucket_links)."""
    num, den = similarity
    spark, scratch = docs.sparkSession, Scratch(docs.sparkSession, "similar")
    ship_package(spark)
    rows = id_and_text(docs).select("doc_id", content_hash(F.col("text")).alias("key"), F.col("text").cast("binary").alias("text"))
    made = rows.mapInArrow(_prefixes(shingle, num, den, *_frequent(rows, shingle)), "doc_id long, key binary, node long, fp long, size long, bits array<long>, wide array<long>, prefix array<long>")
    prints = scratch.put(made, "prints")
    ids = scratch.put(prints.select("doc_id", "key", "node"), "ids")
    best = F.struct(F.col("doc_id").isNull().alias("absent"), "doc_id", "key")
    unique = scratch.put(prints.groupBy("node").agg(F.min(best).alias("best"), F.count("*").alias("n"), F.min("fp").alias("fp"), F.min("size").alias("size"), F.min("bits").alias("bits"), F.min("wide").alias("wide")), "unique")
    fits = lambda a, b: den * F.least(a, b) >= num * F.greatest(a, b)
    known, edgeless = [], spark.createDataFrame([], "a long, b long")

    def sets_of(wanted: DataFrame) -> DataFrame:
        """The sets of the nodes (node, key) and of all asked for before; each is made of its text once."""
        step = len(known)
        for sets in known:
            wanted = wanted.join(sets.select("node"), "node", "left_anti")
        wanted = scratch.put(wanted, f"wanted{step}")
        texts = rows.join(F.broadcast(wanted) if wanted.count() <= ASKED else wanted, "key").select("node", "text").dropDuplicates(["node"])
        known.append(scratch.put(texts.mapInArrow(_sets(shingle), "node long, s array<long>"), f"sets{step}"))
        sets = known[0]
        for more in known[1:]:
            sets = sets.unionByName(more)
        return sets

    def alike(pairs: DataFrame) -> DataFrame:
        """Sizes and parities rule out what they can, wide ones where the others let through, and whole sets decide."""
        step = len(known)
        of = lambda c: unique.select(F.col("node").alias(c), F.col("size").alias(f"n{c}"), F.col("best.key").alias(f"k{c}"), F.col("bits").alias(f"p{c}"))
        differ = sum((F.bit_count(F.get("pa", F.lit(i)).bitwiseXOR(F.get("pb", F.lit(i)))) for i in range(1, 4)), F.bit_count(F.get("pa", F.lit(0)).bitwiseXOR(F.get("pb", F.lit(0)))))
        near = fits(F.col("na"), F.col("nb")) & ((num + den) * differ <= (den - num) * (F.col("na") + F.col("nb")))
        sized = scratch.put(pairs.join(of("a"), "a").join(of("b"), "b").filter(near).select("a", "b", "ka", "kb", (F.col("na") + F.col("nb")).alias("both")), f"near{step}")
        wide = lambda c: unique.select(F.col("node").alias(c), F.col("wide").alias(f"w{c}"))
        far = (num + den) * _differ(F.col("wa"), F.col("wb")) > (den - num) * F.col("both")
        sized = scratch.put(sized.join(wide("a"), "a").join(wide("b"), "b").filter(~F.coalesce(far, F.lit(False))).select("a", "b", "ka", "kb"), f"sized{step}")
        few = F.broadcast if sized.count() <= ASKED else lambda t: t
        sets = sets_of(sized.select(F.col("a").alias("node"), F.col("ka").alias("key")).unionByName(sized.select(F.col("b").alias("node"), F.col("kb").alias("key"))).distinct())
        # what no pair has is not moved, and where pairs are few their first sets meet them in place
        two = few(sized.select("a", "b"))
        left = sets.select(F.col("node").alias("a"), F.col("s").alias("sa")).join(two, "a")
        right = sets.select(F.col("node").alias("b"), F.col("s").alias("sb")).join(few(sized.select("b").distinct()), "b", "left_semi")
        both = left.join(right, "b")
        return both.filter((num + den) * F.size(F.array_intersect("sa", "sb")) >= num * (F.size("sa") + F.size("sb"))).select("a", "b")

    # equal and near fingerprints, each under its least node
    least = scratch.put(unique.groupBy("fp").agg(F.min("node").alias("lo")), "fps")
    linked = links(least.select("fp"), scratch, distance)
    at = lambda c: least.select(F.col("fp").alias(c), F.col("lo").alias(f"{c}_lo"))
    by_print = linked.join(at("a"), "a").join(at("b"), "b").select(F.col("a_lo").alias("a"), F.col("b_lo").alias("b"))
    same = unique.join(least, "fp").filter("node <> lo").select(F.col("lo").alias("a"), F.col("node").alias("b"))

    tokens = prints.select(F.col("node").alias("a"), "size", F.posexplode("prefix").alias("pos", "k")).select("k", "a", (F.shiftleft("size", 32) + F.col("pos")).alias("x"))
    size, pos = lambda x: F.shiftright(x, 32), lambda x: x.bitwiseAND(F.lit((1 << 32) - 1))
    # at the first common shingle no more than the rest of the shorter side can follow
    room = lambda x, y: fits(size(x), size(y)) & ((num + den) * F.least(size(x) - pos(x), size(y) - pos(y)) >= num * (size(x) + size(y)))

    def dealt(met: DataFrame, inside: DataFrame, blocks: Column) -> GroupedData:
        """A row for each block of its bucket that a member meets, by the two blocks; `met`: `inside` and what it brings."""
        blocks = inside.groupBy("k").agg(blocks.cast("int").alias("blocks"))
        out = met.join(blocks, "k").withColumn("block", F.pmod(F.xxhash64("a"), F.col("blocks")).cast("int")).withColumn("to", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
        return out.withColumns({"ti": F.least("block", "to"), "tj": F.greatest("block", "to")}).drop("to", "blocks").groupBy("k", "ti", "tj")

    def crowd(inside: DataFrame) -> DataFrame:
        """Links with the components of all pairs of a bucket's members. Each two blocks of about TILE members are compared in a task: by
        parities, what these leave by wide ones (two bits a hash at most), and what is still left by whole sets. Tasks give members
        or links, never all pairs."""
        inside, many = inside.select("k", "a", "other", size(F.col("x")).alias("size"), pos(F.col("x")).alias("pos")), F.ceil(F.count("*") / TILE)
        for step, (bits, look) in enumerate((("bits", _tiled), ("wide", _met))):
            met = inside.join(unique.select(F.col("node").alias("a"), F.col(bits).alias("bits")), "a")
            inside = scratch.put(dealt(met, inside, many).applyInArrow(look(num, den), "k long, a long, other long, size long, pos long").distinct(), f"crowd{step}")
        left = inside.count()
        if not left:
            return edgeless
        sets = sets_of(inside.select(F.col("a").alias("node")).distinct().join(unique.select("node", F.col("best.key").alias("key")), "node"))
        met = sets.join(F.broadcast(inside) if left <= ASKED else inside, F.col("node") == F.col("a")).select("k", "a", "other", "size", "s")
        found = dealt(met, inside, F.ceil(F.greatest(F.count("*") / TILE, F.sum("size") / SPAN))).applyInArrow(_linked(num, den), "a long, b long")
        return scratch.put(found.distinct(), "crowdlinks")

    edges = bucket_links(tokens, None, alike, scratch, "set", room, by_print.unionByName(same), crowd)
    for name in ("prints", "setmet", *(f"sets{k}" for k in range(len(known)))):
        scratch.drop(name)
    groups = named_components(unique, edges, scratch, "node", "best")
    left, right = salted_pair(ids, groups, "node", "n", ids.count())
    joined = left.join(right, ["node", "salt"], "left")
    return joined.select("doc_id", "key", F.when(F.col("best").isNull(), F.col("doc_id")).otherwise(F.col("best.doc_id")).alias("component_id"), F.coalesce("best.key", "key").alias("component_key"))


def one_of_similar(docs: DataFrame, shingle: int = SHINGLE, similarity: tuple[int, int] = SIMILARITY) -> DataFrame:
    """`docs` with all its columns, less the rows that don't name their component. Rows go by doc_id and text, so
    another text under the same doc_id is judged by itself; rows that repeat both get the same answer."""
    gone = similar(docs, shingle, similarity).filter("not (doc_id <=> component_id and key = component_key)").select(F.col("doc_id").alias("_gone"), F.col("key").alias("_key")).distinct()
    gone = Scratch(docs.sparkSession, "gone").put(gone, "gone")
    gone = F.broadcast(gone) if gone.count() <= ASKED else gone
    return docs.join(gone, docs["doc_id"].eqNullSafe(F.col("_gone")) & (content_hash(F.coalesce(docs["text"], F.lit(""))) == F.col("_key")), "left_anti")
