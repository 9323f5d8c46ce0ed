"""Quotation linking against a plain reading of the same rules, and against its SQL, on conversations that quote."""

import random
import re
from collections import Counter, defaultdict

import duckdb
import pytest

from setdist.llm.quotation import SQL, linked, record_digests, reply_ordered

ROWS = [
    (1, 0, "user", "Hello there\nhow are you\n\nSecond  part"), (1, 1, "assistant", "> Hello there\n> how ARE you\nFine."), (1, 2, "user", ">> Hello there\n>> how are you\n> Fine.\n> > second part\nGood\r\n"),
    (1, 3, "user", "> unknown words\nnothing"), (1, 4, "assistant", "> Second part\n> \n> Good\nboth"), (1, 5, "user", ">both\n\n>nothing\nend"), (2, 0, "user", "> Hello there how are you\nother talk"),
    (2, 1, None, None), (3, 0, "user", ""), (3, 0, "user", ""), (3, 1, "user", "a > b\n>>>>"), (None, 1, "user", "> a"), (4, None, "user", "b"), (5, 0, "u", ">" * 9000 + " deep"), (6, 3, "u", "same"), (6, 3, "u", "> same"), (6, 4, "u", "> same\nx"),
    (7, 0, "a", "One thing. Two things! Three\nmore things? Four"), (7, 1, "b", "On Monday Ann wrote:\n> Two things!\nyes, two"), (7, 2, "a", "Bob wrote on 3 May:\n> Ann said so:\n>> three more things? four\n> yes, two\nthen three"), (7, 3, "c", "she wrote:\nnot a quote\nhe wrote: \n> One thing. then three\nend"),
    (None, None, None, None), (8, None, "u", "x\x01y"), (8, None, "u", "x\x01y"), (8, -200, "u", "early"), (8, 5, "u", "> early\nlate"),
]
SCHEMA = "conv_id long, turn long, role string, text string"
SAID = re.compile(r"(^|[ \t])(wrote|writes|said|schrieb|schreibt|écrit|escribió|escribe)([ \t][^:]*)?:[ \t]*\Z")


def read(text):
    """Own text and (level, passage) of a message."""
    lines = []
    for x in (text or "").replace("\x01", " ").replace("\x02", " ").replace("\r\n", "\n").split("\n"):
        head = re.match(r"[ \t>]*", x).group()
        lines.append((head.count(">"), x[len(head) :] if ">" in head else x))
    kept = [(n, x) for i, (n, x) in enumerate(lines) if not (i + 1 < len(lines) and lines[i + 1][0] > n and SAID.search(x.lower()))]
    parts = []
    for i, (n, x) in enumerate(kept):
        if i and kept[i - 1][0] == n and kept[i - 1][1].strip(" "):
            parts[-1][1].append(x)
        else:
            parts.append((n, [x]))
    norms = [(n, " ".join(" ".join(p).split()).lower()) for n, p in parts]
    return "\n".join(x for n, x in kept if n == 0), [(n, p) for n, p in norms if p]


def threads(rows):
    """Per row: conv_id, turn, role, body, quoted passages, linked ones, parent, root and depth."""
    said, split = defaultdict(dict), lambda p: [x for x in re.sub("([.!?]) ", "\\1\n", p).split("\n") if x]
    for c, t, _, text in rows:
        if c is None or t is None:
            continue
        for n, p in read(text)[1]:
            if n == 0:
                for what in [("all", p), *(("part", x) for x in split(p))]:
                    said[c][what] = min(t, said[c].get(what, t))
    votes = defaultdict(list)
    for c, t, _, text in rows:
        for n, p in read(text)[1] if c is not None and t is not None else []:
            if not n:
                continue
            source = said[c].get(("all", p), t)
            if source >= t:
                hits = Counter(s for x in split(p) if (s := said[c].get(("part", x), t)) < t)
                source = max(hits, key=lambda s: (hits[s], s)) if hits else None
            if source is not None:
                votes[c, t].append((n, source))
    parent = {}
    for at, found in votes.items():
        direct = Counter(s for n, s in found if n == 1)
        if direct:
            parent[at] = max(direct, key=lambda s: (direct[s], s))
    out = []
    for c, t, role, text in rows:
        body, parts = read(text)
        root, depth = t, 0
        while (c, root) in parent:
            root, depth = parent[c, root], depth + 1
        out.append((c, t, role, body, sum(n > 0 for n, _ in parts), len(votes[c, t]) if t is not None and c is not None else 0, parent.get((c, t)), root, depth))
    return out


def quoting(seed, convs=12, turns=30):
    """Conversations whose messages quote others whole, in part, nested and rewrapped."""
    pick, rows = random.Random(seed), []
    for c in range(convs):
        texts = []
        for t in range(pick.randrange(1, turns)):
            lines = []
            for _ in range(pick.randrange(3)):
                if texts and pick.random() < 0.8:
                    old = pick.choice(texts).split("\n")
                    a = pick.randrange(len(old))
                    some = old[a : a + pick.randrange(1, 4)]
                    if pick.random() < 0.3:
                        some = " ".join(some).replace(">", "").split(". ")
                    if pick.random() < 0.4:
                        lines.append("On some day X wrote:")
                    lines += [pick.choice(["> ", ">", " > "]) + x for x in some]
                    lines += [""] * pick.randrange(2)
            for _ in range(pick.randrange(3)):
                lines.append(" ".join(pick.choice(["Yes.", "no", "it is", "WELL!", "a b", f"w{pick.randrange(40)}.", "  two"]) for _ in range(pick.randrange(1, 5))))
            texts.append("\n".join(lines))
            rows.append((c, t, pick.choice(["user", "assistant", None]), texts[-1]))
    return rows


LONG = [(1, t, "u", f"> message {t - 1}.\nmessage {t}.") for t in range(400)]
HUB = [(1, 0, "u", "The first. Of all.")] + [(1, t, "u", f"> Of all.\nanswer {t}") for t in range(1, 600)]


@pytest.mark.parametrize("rows", [ROWS, quoting(1), quoting(2), LONG, HUB], ids=["odd", "random1", "random2", "long", "hub"])
def test_equals_brute_force_and_sql(spark, rows):
    table = spark.createDataFrame([(*r, 7, "k") for r in rows], SCHEMA + ", depth long, k string")
    got = Counter(tuple(r[c] for c in ("conv_id", "turn", "role", "body", "n_quoted", "n_linked", "parent_turn", "root_turn", "depth")) for r in linked(table).collect())
    assert got == Counter(threads(rows))
    found = record_digests(table)
    con = duckdb.connect()
    con.execute("create table conversations (conv_id bigint, turn bigint, role varchar, text varchar)")
    con.executemany("insert into conversations values (?, ?, ?, ?)", rows)
    cur = con.execute(SQL)
    names = [c[0] for c in cur.description]
    want = sorted((tuple(r[names.index(c)] for c in found.columns) for r in cur.fetchall()), key=str)
    assert sorted((tuple(r) for r in found.collect()), key=str) == want


def test_threads_and_bodies(spark):
    rows = spark.createDataFrame(ROWS, SCHEMA)
    got = {(r["conv_id"], r["turn"]): r for r in linked(rows).collect()}
    assert [(got[1, t]["parent_turn"], got[1, t]["root_turn"], got[1, t]["depth"]) for t in range(6)] == [(None, 0, 0), (0, 0, 1), (1, 0, 2), (None, 3, 0), (2, 0, 3), (4, 0, 4)]
    assert got[1, 2]["body"] == "Good\n" and got[1, 2]["max_level"] == 2
    assert got[7, 1]["body"] == "yes, two" and got[7, 1]["parent_turn"] == 0 and got[7, 2]["parent_turn"] == 1 and got[7, 3]["body"] == "she wrote:\nnot a quote\nend"
    chats = {(r["conv_id"], r["root_turn"]): r for r in reply_ordered(rows).collect()}
    assert chats[1, 0]["chat"].startswith("<|user|>\nHello there") and ">" not in chats[1, 0]["chat"].replace("|>", "") and chats[1, 3]["chat"] == "<|user|>\nnothing"
    assert chats[7, 0]["links"] == "0::0,1:0:1,2:1:2,3:2:3"
    assert linked(spark.createDataFrame([], rows.schema)).collect() == []


def test_long_threads_are_cut_and_whole(spark):
    rows = [*LONG, *((1, 7, "u", f"same turn {k}") for k in range(300))]
    records = reply_ordered(spark.createDataFrame(rows, SCHEMA)).collect()
    assert all(r["n_messages"] <= 128 for r in records) and sum(r["n_messages"] for r in records) == 700
    assert {r["root_turn"] for r in records} == {0}
