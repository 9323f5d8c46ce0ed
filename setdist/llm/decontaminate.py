"""Benchmark decontamination by a generalised suffix automaton over the words of test items."""

from __future__ import annotations

import re
from array import array
from bisect import bisect_left

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from setdist.runtime import Scratch, ship_package

WINDOW = 10
#: Item words in one automaton, and automata in one pass over the documents; more items make more passes. Half a
#: million words take about 200 MB while they are built and 30 MB, with the words, in a worker.
WORDS_AT_ONCE, AUTOMATA_AT_ONCE = 500_000, 3
#: Texts that a worker has as Python objects at once.
ROWS = 256
#: Columns of what was found.
FOUND = ("_n_words", "_ranges", "_items")
_FOUND = "_n_words long, _ranges array<long>, _items array<string>"
#: Bytes of words, in a lower-cased text; a word is a run of them.
WORD = re.compile(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
_FOLD = bytes(c + 32 if 65 <= c <= 90 else c if c >= 128 or 48 <= c <= 57 or 97 <= c <= 122 else 32 for c in range(256))


def words_of(text: str) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").translate(_FOLD).split()


class _Runs:
    """The automaton while it grows, a word at a time. Most states go on by one word only, which stands in
    two flat arrays; a state with more has a dict of its own."""

    def __init__(self):
        self.link, self.length = array("i", [-1]), array("i", [0])
        self.word, self.to, self.more = array("i", [0]), array("i", [0]), {}

    def go(self, state: int, c: int) -> int:
        """The state after the word, or -1."""
        if self.word[state] == c:
            return self.to[state]
        return self.more[state].get(c, -1) if state in self.more else -1

    def put(self, state: int, c: int, to: int) -> None:
        if self.word[state] in (0, c):
            self.word[state], self.to[state] = c, to
        else:
            self.more.setdefault(state, {})[c] = to

    def new(self, link: int, length: int) -> int:
        self.link.append(link)
        self.length.append(length)
        self.word.append(0)
        self.to.append(0)
        return len(self.link) - 1

    def split(self, p: int, c: int, q: int) -> int:
        clone = self.new(self.link[q], self.length[p] + 1)
        self.word[clone], self.to[clone] = self.word[q], self.to[q]
        if q in self.more:
            self.more[clone] = dict(self.more[q])
        self.link[q] = clone
        while p >= 0 and self.go(p, c) == q:
            self.put(p, c, clone)
            p = self.link[p]
        return clone

    def add(self, last: int, c: int) -> int:
        q = self.go(last, c)
        if q >= 0:  # an earlier item has this run as well
            return q if self.length[q] == self.length[last] + 1 else self.split(last, c, q)
        new, p = self.new(0, self.length[last] + 1), last
        while p >= 0 and (q := self.go(p, c)) < 0:
            self.put(p, c, new)
            p = self.link[p]
        if p >= 0:
            self.link[new] = q if self.length[q] == self.length[p] + 1 else self.split(p, c, q)
        return new


def _lists(keys: np.ndarray, values: np.ndarray, states: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct values by key: the starts by state, and all the lists in a row."""
    both = np.unique(keys.astype(np.int64) << 32 | values.astype(np.int64))
    return np.searchsorted(both >> 32, np.arange(states + 1)).astype(np.int32), (both & 0xFFFFFFFF).astype(np.int32)


class Automaton:
    """All runs of consecutive words of the items, as states with suffix links, in flat arrays of 32-bit
    numbers: about 30 bytes a state and 8 a transition, besides the words themselves. Words that no item
    has are no word here. A state knows the state that holds its last `window` words, and the nearest
    state up its links that ends a short item; both come from the link's in one pass by length, so the
    build is linear in the words, however much they repeat."""

    def __init__(self, items: list[tuple[str, list[bytes]]], window: int = WINDOW):
        self.window, self.vocab, runs = window, {}, _Runs()
        for _, words in items:
            last = 0
            for w in words:
                last = runs.add(last, self.vocab.setdefault(w, len(self.vocab) + 1))
        self.items = sorted({k for k, words in items if words})
        self.least = min([window, *(len(words) for _, words in items if words)])
        states = len(runs.link)
        self.link, self.length = np.array(runs.link, np.int32), np.array(runs.length, np.int32)
        at_window, order = np.zeros(states, np.int32), np.argsort(self.length, kind="stable").tolist()
        length, link = runs.length, runs.link
        for v in order[1:]:
            if length[v] >= window:
                at_window[v] = v if length[link[v]] < window else at_window[link[v]]
        self.at_window = at_window
        self.full_at, self.full, self.short_at, self.short = self._ends(items, runs, states)
        # a short item as its place and size, by the state of its end
        ends = self.short_at[1:] > self.short_at[:-1]
        near = np.zeros(states, np.int32)
        if len(self.short):
            for v in order[1:]:
                near[v] = v if ends[v] else near[link[v]]
        self.near_short = near
        first = np.array([runs.word[v] != 0 for v in range(states)], np.int32)
        for v, go in runs.more.items():
            first[v] += len(go)
        self.go_at = np.concatenate(([0], np.cumsum(first, dtype=np.int32))).astype(np.int32)
        self.words, self.to = np.zeros(int(self.go_at[-1]), np.int32), np.zeros(int(self.go_at[-1]), np.int32)
        for v in range(states):
            if runs.word[v]:
                go = sorted([(runs.word[v], runs.to[v]), *runs.more.get(v, {}).items()])
                a = self.go_at[v]
                self.words[a : a + len(go)], self.to[a : a + len(go)] = zip(*go, strict=True)

    def _ends(self, items, runs: _Runs, states: int):
        """Items by the state of each of their windows, and short ones by the state of their end."""
        place = {k: i for i, k in enumerate(self.items)}
        if len(place) << 4 >= 1 << 31 or self.window > 16:
            raise ValueError("too many items, or words in a window")
        full, whose, ends, which = array("i"), array("i"), array("i"), array("i")
        for key, words in items:
            state = 0
            for i, w in enumerate(words, 1):
                state = runs.go(state, self.vocab[w])
                if i >= self.window:
                    full.append(self.at_window[state])
                    whose.append(place[key])
            if 0 < len(words) < self.window:
                while runs.length[runs.link[state]] >= len(words):
                    state = runs.link[state]
                ends.append(state)
                which.append(place[key] << 4 | len(words))
        return *_lists(np.array(full, np.int32), np.array(whose, np.int32), states), *_lists(np.array(ends, np.int32), np.array(which, np.int32), states)

    @property
    def bytes(self) -> int:
        return sum(x.nbytes for x in vars(self).values() if isinstance(x, np.ndarray))

    def _views(self):
        """Views that give plain numbers, made once a process."""
        if not hasattr(self, "_seen"):
            self._seen = [memoryview(x) for x in (self.go_at, self.words, self.to, self.link, self.length)]
        return self._seen

    def __getstate__(self):
        return {k: v for k, v in vars(self).items() if k != "_seen"}

    def walked(self, ids: list[int]):
        """(state, length) at each word: the longest run of item words that ends there."""
        go_at, known, to, link, length = self._views()
        state, n = 0, 0
        for c in ids:
            while True:
                a, b = go_at[state], go_at[state + 1]
                k = a if b - a == 1 else bisect_left(known, c, a, b)
                if k < b and known[k] == c:
                    state, n = to[k], n + 1
                    break
                if not state:
                    n = 0
                    break
                state = link[state]
                n = length[state]
            yield state, n

    def lengths(self, words: list[bytes]) -> list[int]:
        return [n for _, n in self.walked([self.vocab.get(w, 0) for w in words])]

    def hits(self, words: list[bytes]) -> tuple[list[tuple[int, int]], set[int]]:
        """Ranges of words inside windows, merged and in order, and the items that have windows here."""
        get, window, spans, states, found = self.vocab.get, self.window, [], set(), set()
        ids = np.fromiter((get(w, 0) for w in words), np.int64, len(words))
        known = np.flatnonzero(np.diff(np.concatenate(([False], ids > 0, [False])).astype(np.int8)))
        shorts = bool(len(self.short))
        for a, b in known.reshape(-1, 2).tolist():
            if b - a < self.least:  # too short a run of item words for any window
                continue
            for i, (state, n) in enumerate(self.walked(ids[a:b].tolist()), a + 1):
                back = 0
                if n >= window:
                    back = window
                    states.add(int(self.at_window[state]))
                if shorts:
                    back = max(back, self._short_ends(state, n, found))
                if back:
                    start = i - back
                    while spans and spans[-1][1] >= start:
                        start = min(start, spans.pop()[0])
                    spans.append((start, i))
        for v in states:
            found.update(self.full[self.full_at[v] : self.full_at[v + 1]].tolist())
        return spans, found

    def _short_ends(self, state: int, n: int, found: set[int]) -> int:
        """Adds the short items that end here to `found`; the size of the largest."""
        back, v = 0, int(self.near_short[state])
        while v:
            for item in self.short[self.short_at[v] : self.short_at[v + 1]].tolist():
                if (size := item & 15) <= n:
                    back = max(back, size)
                    found.add(item >> 4)
            v = int(self.near_short[self.link[v]])
        return back


def _merged(a: list[tuple[int, int]], b: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for x, y in sorted([*a, *b]):
        if out and out[-1][1] >= x:
            out[-1] = (out[-1][0], max(out[-1][1], y))
        else:
            out.append((x, y))
    return out


def cut_spans(text: str, spans: list[tuple[int, int]]) -> str:
    """The text without the words of the spans, and what stands between them."""
    raw = text.encode("utf-8", "surrogatepass")
    folded = bytes(raw).translate(_FOLD)
    at = [m.span() for m in re.finditer(rb"[^ ]+", folded)]
    out, last = [], 0
    for a, b in spans:
        out.append(raw[last : at[a][0]])
        last = at[b - 1][1]
    return b"".join([*out, raw[last:]]).decode("utf-8", "surrogatepass")


def _passed(shared, text_at: int, earlier: bool, finish):
    """A pass with a few automata. `finish` makes a batch of the rows' columns, and per row the words, the
    ranges of hit words and the items; with `earlier`, the last two columns have those of passes before."""

    def run(batches):
        automata = shared.value
        for batch in batches:
            for k in range(0, batch.num_rows, ROWS):
                part, rows = batch.slice(k, ROWS), []
                texts = part.column(text_at).to_pylist()
                before = [part.column(part.num_columns - j).to_pylist() for j in (2, 1)] if earlier else None
                for i, text in enumerate(texts):
                    words, spans, names = words_of(text or ""), [], set()
                    if before:
                        flat, names = before[0][i], {*before[1][i]}
                        spans = list(zip(flat[::2], flat[1::2], strict=True))
                    for automaton in automata:
                        more, found = automaton.hits(words)
                        spans = _merged(spans, more) if spans and more else spans or more
                        names.update(automaton.items[x] for x in found)
                    rows.append((len(words), spans, sorted(names)))
                yield finish(part.select(list(range(part.num_columns - 3))) if earlier else part, texts, rows)

    return run


def _with_finds(part: pa.RecordBatch, texts, rows) -> pa.RecordBatch:
    n, spans, items = zip(*rows, strict=True)
    columns = [*part.columns, pa.array(n, pa.int64()), pa.array([[x for s in each for x in s] for each in spans], pa.list_(pa.int64())), pa.array(items, pa.list_(pa.string()))]
    return pa.RecordBatch.from_arrays(columns, names=[*part.schema.names, *FOUND])


def _blocks(benchmark: DataFrame, words_at_once: int):
    held, n = [], 0
    for row in benchmark.select(F.col("item_id").cast("string"), "text").orderBy("item_id", "text").toLocalIterator():
        words = words_of(row["text"] or "")
        if row["item_id"] is None or not words:
            continue
        if held and n + len(words) > words_at_once:
            yield held
            held, n = [], 0
        held.append((row["item_id"], words))
        n += len(words)
    if held:
        yield held


def _columns(docs: DataFrame) -> str:
    return ", ".join(f"`{f.name.replace('`', '``')}` {f.dataType.simpleString()}" for f in docs.schema)


def _passes(docs: DataFrame, benchmark: DataFrame, window: int, words_at_once: int, finish, schema: str) -> DataFrame:
    """`finish` of all automata's finds. Between passes the rows are written with what was found, and the
    last pass finishes them, so a text goes to a Python worker once a pass."""
    spark = docs.sparkSession
    ship_package(spark)
    scratch, text_at, out, held, n = Scratch(spark, "leaks"), docs.columns.index("text"), docs, [], 0
    for items in _blocks(benchmark, words_at_once):
        if len(held) == AUTOMATA_AT_ONCE:
            shared = spark.sparkContext.broadcast(held)
            out = scratch.put(out.mapInArrow(_passed(shared, text_at, n > 0, _with_finds), f"{_columns(docs)}, {_FOUND}"), f"pass{n}")
            shared.unpersist()
            if n:
                scratch.drop(f"pass{n - 1}")
            held, n = [], n + 1
        held.append(Automaton(items, window))
    return out.mapInArrow(_passed(spark.sparkContext.broadcast(held), text_at, n > 0, finish), schema)


def find_contamination(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, words_at_once: int = WORDS_AT_ONCE) -> DataFrame:
    """`docs` with _n_words, _ranges (start and end word of each hit stretch, flat) and _items.

    A window is `window` consecutive words of an item, or a whole shorter item that has words; a
    word inside any occurrence of a window is hit. Null texts have no words; items with a null
    item_id or no words are left out; rows with one item_id are one item. All other columns stay.
    The items are read in blocks of `words_at_once` words, so what the driver holds and broadcasts is
    bounded, but for an item that has more words itself; more blocks make more passes over the
    documents, with written tables between."""
    return _passes(docs, benchmark, window, words_at_once, _with_finds, f"{_columns(docs)}, {_FOUND}")


def contamination_report(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """Per row: doc_id, n_words, n_hit, n_items, items_sha256, contaminated, longest_hit."""
    found = find_contamination(docs.select(F.col("doc_id").cast("long"), "text"), benchmark, window)
    lengths = F.expr("if(size(_ranges) > 0, transform(sequence(1, cast(size(_ranges) div 2 as int)), i -> get(_ranges, 2 * i - 1) - get(_ranges, 2 * i - 2)), cast(array() as array<bigint>))")
    return found.select("doc_id", "_n_words", "_items", lengths.alias("_lengths")).select(
        "doc_id", F.col("_n_words").alias("n_words"), F.aggregate("_lengths", F.lit(0).cast("long"), lambda a, b: a + b).alias("n_hit"), F.size("_items").cast("long").alias("n_items"),
        F.sha2(F.array_join("_items", ",").cast("binary"), 256).alias("items_sha256"), (F.size("_lengths") > 0).alias("contaminated"),
        F.coalesce(F.array_max("_lengths"), F.lit(0)).cast("long").alias("longest_hit"),
    )


def _cleaned(text_at: int, chars_at: int | None, window: int, min_span: int, max_coverage: float):
    def finish(part: pa.RecordBatch, texts, rows) -> pa.RecordBatch:
        keep, changed, chars = [], False, None
        if chars_at is not None:
            chars = part.column(chars_at).to_pylist()
        for i, (text, (n, spans, _)) in enumerate(zip(texts, rows, strict=True)):
            keep.append(sum(b - a for a, b in spans) <= max_coverage * n)
            cut = [(a, b) for a, b in spans if b - a >= min_span or b - a < window]
            if cut and keep[-1]:
                changed, texts[i] = True, cut_spans(text, cut)
            if chars is not None:
                chars[i] = None if texts[i] is None else len(texts[i])
        columns = list(part.columns)
        if changed:
            columns[text_at] = pa.array(texts, part.schema.field(text_at).type)
        if chars is not None:
            columns[chars_at] = pa.array(chars, part.schema.field(chars_at).type)
        return pa.RecordBatch.from_arrays(columns, names=part.schema.names).filter(pa.array(keep, pa.bool_()))

    return finish


def without_contamination(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, min_span: int = WINDOW, max_coverage: float = 0.5, words_at_once: int = WORDS_AT_ONCE) -> DataFrame:
    """`docs` with the same columns: hit stretches of `min_span` words or more are cut out of the
    texts; a document more than `max_coverage` of whose words are hit goes as a whole. A stretch
    shorter than a window comes from a short item and is cut whatever its length. n_chars, if it is
    there and an integer, is the new text's. Clean texts stay byte for byte; null texts stay null.
    Finding and cutting are one pass, so a text crosses to a Python worker and back once."""
    numbers = {f.name for f in docs.schema if f.dataType.simpleString() in ("tinyint", "smallint", "int", "bigint")}
    chars_at = docs.columns.index("n_chars") if "n_chars" in numbers else None
    return _passes(docs, benchmark, window, words_at_once, _cleaned(docs.columns.index("text"), chars_at, window, min_span, max_coverage), _columns(docs))
