"""The pipeline against brute force, stage by stage."""

import hashlib
import re

import corpus_pipeline
from setdist.llm.common import table
from setdist.llm.langid import Judge, learn
from setdist.runtime import Scratch
from tests.llm.test_documents import ODD, SCHEMA_NAMES, frame
from tests.llm.test_shingle_join import kept_by_force


def test_stages_and_run(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    judge = Judge(learn(docs))
    texts = {i: t for i, t in texts.items() if judge(t)[0] != "und" and judge(t)[1] >= corpus_pipeline.LANGUAGE_MARGIN}
    scratch, seen, kept = Scratch(spark, "test"), docs, []
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, seen, sf_dir)
        assert out.columns == docs.columns
        seen = scratch.put(out, name)
        kept.append({r["doc_id"]: r["text"] for r in seen.collect()})
    assert kept[0] == texts
    first = {}
    for i in sorted(texts):
        first.setdefault(texts[i], i)
    texts = {i: t for t, i in first.items()}
    assert kept[1] == texts
    texts = dict(kept_by_force(sorted(texts.items())))
    assert kept[2] == texts
    word = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    words = lambda t: word.findall("".join(c.lower() if "A" <= c <= "Z" else c for c in t))
    wins = {tuple(w[i : i + 10]) for r in table(spark, sf_dir, "benchmark").collect() for w in [words(r["text"])] for i in range(max(1, len(w) - 9)) if w}
    for i, t in texts.items():
        w = words(t)
        hit = {x for n in {len(v) for v in wins} for a in range(len(w) - n + 1) if tuple(w[a : a + n]) in wins for x in range(a, a + n)}
        assert (i in kept[3]) == (2 * len(hit) <= len(w))
        if i in kept[3]:
            assert words(kept[3][i]) == [x for k, x in enumerate(w) if k not in hit] and (hit or kept[3][i] == t)
    rows = corpus_pipeline.run(spark, sf_dir).collect()
    assert {r["doc_id"]: r["decoded_sha256"] for r in rows} == {i: hashlib.sha256(t.encode()).hexdigest() for i, t in kept[3].items()}


def _staged(spark, docs, sf_dir):
    scratch = Scratch(spark, "test")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, sf_dir)
        assert out.columns == docs.columns
        docs = scratch.put(out, name)
    return docs, corpus_pipeline.STAGES[-1][1](spark, docs, sf_dir)


def test_odd_rows_pass_every_stage(spark, sf_dir):
    given = [(r["doc_id"], r["text"], r["lang"]) for r in table(spark, sf_dir, "documents").select("doc_id", "text", "lang").collect()]
    item = table(spark, sf_dir, "benchmark").first()["text"]
    clean = max((t for _, t, x in given if x == "en"), key=len)[:3000]
    other = [t for _, t, x in given if x == "fr"][:3]
    lone = " ".join(other[1].split()[::-1])
    odd = [*ODD, (3, clean), (5, other[0]), (5, clean), (None, clean), (None, clean), (6, clean + " more at the end"), (None, lone), (None, lone), (7, other[2]), (7, other[2])]
    rows = [(i + 10**6, t, x) for i, t, x in given] + [(i, t, None) for i, t in odd] + [(8 * 10**6, f"{item} {item}", None), (9 * 10**6, f"{clean[::-1]} {other[0]} {item} {clean[500:1500][::-1]}", None)]
    docs = spark.createDataFrame([(i, t, x, "s", len(t or ""), "h", 1, 2, 3, 4) for i, t, x in rows], frame(spark, []).schema)
    assert docs.columns == SCHEMA_NAMES
    kept, out = _staged(spark, docs, sf_dir)
    left = [(r["doc_id"], r["text"]) for r in kept.collect()]
    assert (3, clean) in left and (5, other[0]) in left and (5, clean) not in left and (None, clean) not in left and (6, clean + " more at the end") not in left
    assert left.count((None, lone)) == 1 and left.count((7, other[2])) == 1
    assert not any(t is None or not t.strip() for _, t in left) and not any(i == 8 * 10**6 for i, _ in left)
    assert item not in dict(left)[9 * 10**6] and other[0] in dict(left)[9 * 10**6]
    assert sorted((r["doc_id"] or 0, r["decoded_sha256"]) for r in out.collect()) == sorted((i or 0, hashlib.sha256(t.encode()).hexdigest()) for i, t in left)


def test_an_empty_table_passes_every_stage(spark, sf_dir):
    kept, out = _staged(spark, frame(spark, []), sf_dir)
    assert kept.collect() == [] and out.collect() == []
