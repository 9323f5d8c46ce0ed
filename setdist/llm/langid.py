"""Language identification by compression: the dictionary that makes a text smallest wins."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from setdist.llm.common import held_out
from setdist.runtime import ship_package

#: Training documents of a language at most, bytes taken of each, and bytes in its dictionary.
SAMPLE_DOCS, SAMPLE_BYTES, DICTIONARY_BYTES = 400, 1 << 10, 32 << 10
#: Bytes compressed at a time, so that a long text is measured by the dictionaries and not by itself.
CHUNK, LEVEL = 8192, 6
#: Texts of fewer bytes are measured after HEADS pieces of HEAD_BYTES of the dictionary each: alone they mostly come
#: out at the same size for all, since zstandard stores what it can't make smaller.
SHORT, HEADS, HEAD_BYTES = 128, 4, 256
UNDETERMINED = "und"
#: ASCII that isn't a lower-case letter counts as white space.
_LETTERS = bytes(c if c >= 128 or 97 <= c <= 122 else 32 for c in range(256))


def folded(text: str) -> bytes:
    """Lower case, without ASCII digits and marks, single spaces: what tells languages apart."""
    return b" ".join(text.lower().encode("utf-8", "surrogatepass").translate(_LETTERS).split())


def sample_ids(training: DataFrame, per_language: int) -> DataFrame:
    """doc_id and lang of `per_language` rows of each language at most: the one of the smallest hash
    in each of as many parts that rows are dealt to by another, so no task ranks a whole language."""
    order, part = F.xxhash64("doc_id", F.lit(11)), F.pmod(F.xxhash64("doc_id", F.lit(12)), F.lit(per_language))
    few = training.groupBy("lang", part.alias("part")).agg(F.min(F.struct(order.alias("o"), "doc_id")).alias("m"))
    return few.select(F.col("m.doc_id").alias("doc_id"), "lang")


def learn(docs: DataFrame, per_language: int = SAMPLE_DOCS, size: int = DICTIONARY_BYTES) -> dict[str, bytes]:
    """A raw-content dictionary for each non-null lang of the training rows: pieces from the middle of
    `per_language` documents at most (a documented bound of the fit), each cut to an equal share of `size`
    bytes, 64 at least: about 81 of each of 400. The pieces come to the driver, so what it holds grows with the
    number of different languages and not with the rows. Rows whose
    crc32(doc_id as text) mod 5 is 0, and null or empty texts, are never learned from."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("lang").cast("string").alias("lang"), "text")
    training = rows.filter(F.col("lang").isNotNull() & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    chosen = sample_ids(training, per_language)
    text = F.expr(f"substring(text, greatest(1, length(text) div 2 - {SAMPLE_BYTES // 2}), {SAMPLE_BYTES})")
    # per_language rows a language of SAMPLE_BYTES characters at most
    pieces = training.join(F.broadcast(chosen), ["doc_id", "lang"]).filter("length(text) > 0").select("lang", "doc_id", text.alias("piece")).distinct().orderBy("lang", F.xxhash64("doc_id", F.lit(11)), "doc_id", "piece").collect()
    out: dict[str, list[bytes]] = {}
    for r in pieces:
        out.setdefault(r["lang"], []).append(folded(r["piece"]))
    share = {k: max(64, size // max(1, min(len(v), per_language))) for k, v in out.items()}
    return {k: b" ".join(x[: share[k]] for x in v)[:size] for k, v in out.items()}


class Judge:
    def __init__(self, dictionaries: dict[str, bytes]):
        import zstandard

        self.langs, self.by = sorted(dictionaries), []
        for k in self.langs:
            content = zstandard.ZstdCompressionDict(dictionaries[k], dict_type=zstandard.DICT_TYPE_RAWCONTENT)
            content.precompute_compress(level=LEVEL)
            self.by.append(zstandard.ZstdCompressor(level=LEVEL, dict_data=content, write_content_size=False, write_checksum=False).compress)
        cut = lambda x, i: x[i * len(x) // HEADS :][:HEAD_BYTES] + b" "
        self.heads = [[cut(dictionaries[k], i) for i in range(HEADS)] for k in self.langs]
        self.alone = [sum(len(compress(head)) for head in heads) for compress, heads in zip(self.by, self.heads, strict=True)]

    def sizes(self, raw: bytes) -> list[int]:
        chunks = [raw[k : k + CHUNK] for k in range(0, len(raw), CHUNK)]
        return [sum(len(compress(c)) for c in chunks) for compress in self.by]

    def fine_sizes(self, raw: bytes) -> list[int]:
        """What the text adds to pieces of the dictionary, so that a byte saved on a short match shows."""
        chunks = [raw[k : k + CHUNK] for k in range(0, len(raw), CHUNK)]
        return [sum(len(compress(head + c)) for c in chunks for head in heads) - len(chunks) * alone for compress, heads, alone in zip(self.by, self.heads, self.alone, strict=True)]

    def __call__(self, text: str | None) -> tuple[str, float]:
        """The language and the margin: by what share the best is smaller than the second. Short texts, and those
        two languages make equally small, go by the finer sizes; of equals in those the first by name."""
        if not self.langs or not text or not any(map(str.isalpha, text)):
            return UNDETERMINED, 0.0
        raw = folded(text)
        ranked = sorted(zip(self.fine_sizes(raw) if len(raw) < SHORT else self.sizes(raw), self.langs, strict=True))
        if len(ranked) > 1 and ranked[0][0] == ranked[1][0] and len(raw) >= SHORT:
            ranked = sorted(zip(self.fine_sizes(raw), self.langs, strict=True))
        if len(ranked) == 1:
            return ranked[0][1], 1.0
        return ranked[0][1], 1 - max(0, ranked[0][0]) / ranked[1][0] if ranked[1][0] > 0 else 0.0


def _judged(dictionaries):
    def run(batches):
        judge = Judge(dictionaries)
        for batch in batches:
            for k in range(0, batch.num_rows, 256):
                part = batch.slice(k, 256)
                langs, scores = zip(*map(judge, part.column(part.num_columns - 1).to_pylist()), strict=True)
                yield pa.RecordBatch.from_arrays([*part.columns[:-1], pa.array(langs, pa.string()), pa.array(scores, pa.float64())], names=[*part.schema.names[:-1], "lang_pred", "score"])

    return run


def identify(docs: DataFrame, dictionaries: dict[str, bytes]) -> DataFrame:
    """doc_id, lang_pred, score (the margin, 0 to 1) of every whole text. `und` with score 0 for a
    text that is null or has no letter, or if no language was learned."""
    ship_package(docs.sparkSession)
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text")).mapInArrow(_judged(dictionaries), "doc_id long, lang_pred string, score double")


def _accepted(dictionaries, text_at: int, margin: float):
    def run(batches):
        judge = Judge(dictionaries)
        for batch in batches:
            for k in range(0, batch.num_rows, 256):
                part = batch.slice(k, 256)
                got = map(judge, part.column(text_at).to_pylist())
                yield part.filter(pa.array([lang != UNDETERMINED and score >= margin for lang, score in got], pa.bool_()))

    return run


def accepted_languages(docs: DataFrame, dictionaries: dict[str, bytes], margin: float) -> DataFrame:
    """`docs` with all its columns, less rows that are `und` (null texts and those without letters too, or all if
    no language was learned) or whose margin is under `margin`. Rows that repeat are judged alike."""
    ship_package(docs.sparkSession)
    return docs.mapInArrow(_accepted(dictionaries, docs.columns.index("text"), margin), docs.schema)


def predictions(spark: SparkSession, docs: DataFrame) -> DataFrame:
    found = identify(docs, learn(docs))
    return found.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")
