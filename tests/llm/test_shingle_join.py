"""The pipeline's near-duplicate stage against brute force over all pairs."""

import random
import re

import numpy as np
import xxhash
from pyspark.sql import functions as F

import corpus_pipeline
from setdist.llm import shingle_join
from setdist.llm.common import table
from setdist.llm.simhash import fingerprint
from setdist.runtime import Scratch
from tests.llm.test_documents import roots


def shingles(text):
    w = (text or "").encode().lower().split()
    return frozenset(tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))) if w else frozenset()


def kept_by_force(rows):
    sets = {k: shingles(t) for k, (_, t) in enumerate(rows)}
    alike = lambda x, y: x == y or 5 * len(x & y) >= 4 * len(x | y)
    top = roots(sets, [(a, b) for a in sets for b in sets if a < b and alike(sets[a], sets[b])])
    least = {}
    for k, r in top.items():
        if rows[k][0] is not None:
            least[r] = min(least.get(r, rows[k][0]), rows[k][0])
    return sorted(((i, t) for k, (i, t) in enumerate(rows) if i == least.get(top[k])), key=str)


def words(seed, n):
    draw = random.Random(seed)
    return [f"w{draw.randrange(5000)}" for _ in range(n)]


def test_stage_equals_brute_force(spark, monkeypatch):
    base, rows = words(1, 200), []
    for k in range(12):  # 0 to 11 words replaced, so similarities from 1 down past 0.8
        one = list(base)
        for j in range(k):
            one[7 + 16 * j] = f"x{k}_{j}"
        rows.append((20 + k, " ".join(one)))
    block = " ".join(words(2, 60))
    rows += [(100 + k, f"{block} {' '.join(words(50 + k, 12 * k))}") for k in range(12)]
    rows += [(200, "One two\tTHREE"), (201, "one  two three"), (202, "one two four"), (203, None), (204, ""), (None, " ".join(base[:-3])), (40, "another text altogether"), (205, "another text altogether"), (21, "under an id that a near copy has")]
    docs = spark.createDataFrame([(*r, "k") for r in rows], "doc_id long, text string, lang string")
    want = kept_by_force(rows)
    from setdist.llm import components

    for frequent, crowded, tile in ((1 << 17, 16, 1024), (0, 16, 1024), (0, 1, 3)):  # the order of shingles and the way of crowded buckets change nothing
        monkeypatch.setattr(shingle_join, "FREQUENT", frequent)
        monkeypatch.setattr(components, "CROWD", crowded)
        monkeypatch.setattr(shingle_join, "TILE", tile)
        out = corpus_pipeline.near(spark, docs, "")
        assert out.columns == docs.columns
        assert sorted(((r["doc_id"], r["text"]) for r in out.collect()), key=str) == want
    assert corpus_pipeline.near(spark, docs.limit(0), "").collect() == []


def test_odd_ids(spark):
    rows = [(3, "b c"), (5, "a"), (5, "b c"), (None, "b c"), (None, "b c"), (None, "d e"), (None, "D E"), (7, "A"), (8, "x"), (8, "X")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted(((r["doc_id"], r["text"]) for r in corpus_pipeline.near(spark, docs, "").collect()), key=str)
    assert got[:2] == [(3, "b c"), (5, "a")] and len(got) == 4
    assert got[2][0] == 8 and got[2][1] in "xX" and got[3][0] is None and got[3][1].lower() == "d e"


def test_a_large_group_costs_a_comparison_a_member(spark, monkeypatch):
    from setdist.llm import components

    base, listed, true = words(9, 300), [], components.bucket_links
    docs = spark.createDataFrame([(k, " ".join([*base[: k % 290], f"z{k}", *base[k % 290 :]])) for k in range(300)], "doc_id long, text string")
    monkeypatch.setattr(shingle_join, "bucket_links", lambda members, probes, verify, *rest: true(members, probes, lambda pairs: (listed.append(pairs.count()), verify(pairs))[1], *rest))
    assert [r["doc_id"] for r in corpus_pipeline.near(spark, docs, "").collect()] == [0]
    assert sum(listed) < 300 * 60 < 300 * 299 / 2


def test_a_borderline_group(spark, monkeypatch):
    """Copies of one base that are mostly under the bar to each other, so that no member's links tell the group."""
    from setdist.llm import components

    pick, base, rows = random.Random(4), words(12, 150), []
    for k in range(160):
        one = list(base)
        for j in pick.sample(range(150), pick.choice([2, 2, 3, 3, 4])):
            one[j] = f"q{k}_{j}"
        rows.append((k, " ".join(one)))
    want = kept_by_force(rows)
    assert 2 < len(want) < 160
    monkeypatch.setattr(components, "CROWD", 3)
    monkeypatch.setattr(shingle_join, "TILE", 32)
    got = corpus_pipeline.near(spark, spark.createDataFrame(rows, "doc_id long, text string"), "").collect()
    assert sorted(((r["doc_id"], r["text"]) for r in got), key=str) == want


def test_stage_on_given_documents(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    rows = [(r["doc_id"], r["text"]) for r in docs.collect()]
    got = sorted(((r["doc_id"], r["text"]) for r in corpus_pipeline.near(spark, docs, sf_dir).collect()), key=str)
    assert got == kept_by_force(rows)


def test_near_copy_of_many_bits(spark):
    base = words(5, 150)
    for k in range(1000):
        other = list(base)
        other[40], other[90] = f"y{k}", f"z{k}"
        a, b = " ".join(base), " ".join(other)
        if bin(fingerprint(a.encode()) ^ fingerprint(b.encode())).count("1") > 6:
            break
    assert len(shingles(a) & shingles(b)) / len(shingles(a) | shingles(b)) >= 0.8
    docs = spark.createDataFrame([(1, a), (2, b)], "doc_id long, text string")
    assert [r["doc_id"] for r in corpus_pipeline.near(spark, docs, "").collect()] == [1]


def test_wide_parities_never_rule_a_link_out(spark):
    """Halved or not, they differ in no more bits than the sets do in hashes, and in nearly as many."""
    pick = np.random.default_rng(5)
    rows = []
    for n, gone, more in [(0, 0, 0), (1, 0, 0), (250, 5, 20), (250, 25, 26), (1000, 90, 100), (1020, 3, 40), (3000, 500, 20), (5000, 0, 5)]:
        x = np.unique(pick.integers(-(2**63), 2**63 - 1, n))
        y = np.unique(np.concatenate([x[gone:], pick.integers(-(2**63), 2**63 - 1, more)]))
        rows.append((len(np.setxor1d(x, y)), shingle_join._wide(x).tolist(), shingle_join._wide(y).tolist()))
    assert any(len(a) != len(b) for _, a, b in rows)
    for left, right in (("a", "b"), ("b", "a")):
        got = spark.createDataFrame(rows, "d int, a array<long>, b array<long>").select("d", shingle_join._differ(F.col(left), F.col(right)).alias("n")).collect()
        assert all(0.6 * r["d"] <= r["n"] <= r["d"] for r in got)


def test_long_texts_that_share_a_passage_need_no_sets(spark, monkeypatch):
    """And what tasks get of a crowded bucket's members does not grow with their texts."""
    from setdist.llm import components

    monkeypatch.setattr(components, "CROWD", 3)
    passage, seen, made, put = " ".join(words(3, 300)), [], [], Scratch.put

    def spied(self, df, tag, *rest):
        out = put(self, df, tag, *rest)
        made.append(out.count() if re.fullmatch(r"sets\d+", tag) else 0)
        return out

    true = shingle_join._tiled

    def tiled(num, den):
        run = true(num, den)

        def watched(rows):
            assert rows.nbytes <= 200 * len(rows)
            return run(rows)

        return watched

    monkeypatch.setattr(Scratch, "put", spied)
    monkeypatch.setattr(shingle_join, "_tiled", tiled)
    rows = [(k, f"{' '.join(words(100 + k, 2200))} {passage}") for k in range(24)]
    monkeypatch.setattr(shingle_join, "_frequent", lambda *_: (seen.append(1), (np.empty(0, np.int64), np.empty(0, np.int64)))[1])
    got = corpus_pipeline.near(spark, spark.createDataFrame(rows, "doc_id long, text string"), "").collect()
    assert seen and len(got) == 24 and sum(made) == 0


def test_a_crowded_bucket_gives_links_not_pairs(spark, monkeypatch):
    """Of a group with most pairs linked its tasks give fewer links than members, all true, with the components of all."""
    base, pick, rows = words(21, 200), random.Random(7), []
    for k in range(240):
        one = list(base)
        for j in pick.sample(range(200), 2):
            one[j] = f"v{k}_{j}"
        rows.append((k, one))
    seen, sets = [], [shingle_join.shingles(" ".join(t).encode()) for _, t in rows]

    def spied(members, probes, verify, scratch, tag, fits, more, crowd):
        inside = members.select("k", "a", "x").distinct().withColumn("other", F.col("a"))
        out = crowd(inside)
        most = inside.groupBy("k").count().filter("count > 1").agg(F.sum(F.col("count") - 1)).first()[0]
        seen.append((out.collect(), out.count(), most))
        return out

    monkeypatch.setattr(shingle_join, "bucket_links", spied)
    docs = spark.createDataFrame([(k, " ".join(t)) for k, t in rows], "doc_id long, text string")
    near = shingle_join.similar(docs).collect()
    place = {np.array(xxhash.xxh3_64_intdigest(s.tobytes()), np.uint64).view(np.int64).item(): k for k, s in enumerate(sets)}
    alike = lambda a, b: 9 * len(np.intersect1d(sets[a], sets[b])) >= 4 * (len(sets[a]) + len(sets[b]))
    links = [(a, b) for a in range(240) for b in range(a) if alike(a, b)]
    found, n, most = seen[0]
    got = [(place[r["a"]], place[r["b"]]) for r in found]
    assert all(alike(*p) for p in got) and n == len(set(got)) <= most
    assert roots(range(240), got) == roots(range(240), links)
    assert n < len(links) / 4
    assert {r["doc_id"]: r["component_id"] for r in near} == roots(range(240), links)
