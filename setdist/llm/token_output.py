"""Token ids of documents as a compact binary dataset, and its reader."""

from __future__ import annotations

import re
import zlib
from collections.abc import Callable, Iterator
from struct import pack

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from setdist.llm import rans
from setdist.llm.common import id_and_text
from setdist.runtime import Scratch, partitions, ship_package

#: Bytes of pieces and their ids, as Python holds them, that a worker remembers. Bounds memory only: other
#: pieces are encoded anew.
REMEMBERED = 64 << 20
#: Bytes of a remembered piece besides its characters and ids: two objects and a place in the table.
_OVERHEAD = 33 + 33 + 100
#: Ids in a block, but for a longer document, which is a block of its own.
BLOCK_IDS = 1 << 19

#: Bytes of texts of ASCII without the apostrophe, and letters from U+00C0 to U+00FF.
_PLAIN = bytes(c for c in range(256) if c < 128 and c != 39 or c == 0xC3 or 0x80 <= c < 0xC0 and c not in (0x97, 0xB7))
_PIECE = re.compile(rb"[a-z\x80-\xff]+|[^a-z\x80-\xff \t\n\r\x0b\x0c]+")
#: How byte-level models show the bytes that have no sign of their own, by the order they come in.
_SHOWN = {b: 256 + i for i, b in enumerate(b for b in range(256) if not (33 <= b <= 126 or 161 <= b <= 172 or 174 <= b))}
_LETTERS = re.compile(rb"(?:[a-z]|\xc3[\x80-\x96\x98-\xb6\xb8-\xbf])+")

_workers: dict[str, WordEncoder] = {}


class _Remembered(dict):
    """Ids by piece. One that is missing is encoded when it is asked for, and kept while there is room; past that it is
    kept in `passing`, which the encoder empties after each batch."""

    def __init__(self, encode: Callable[[bytes], bytes]):
        self.encode, self.held, self.passing = encode, 0, {}

    def __missing__(self, piece: bytes) -> bytes:
        if (ids := self.passing.get(piece)) is None:
            self.keep(piece, ids := self.encode(piece))
        return ids

    def keep(self, piece: bytes, ids: bytes) -> None:
        if (more := len(piece) + len(ids) + _OVERHEAD) + self.held <= REMEMBERED:
            self[piece] = ids
            self.held += more
        else:
            self.passing[piece] = ids


class WordEncoder:
    """Ids of whole texts by a tokenizers file whose model drops white space and never joins letters
    with anything else, so that a text's ids are those of its pieces in a row. Pieces that were seen
    are remembered. Others are encoded when they first come, but those of texts of other signs many
    at a time, and told apart after. The file's added tokens are found first, in the text as it is,
    as the library does; each is its id.

    Of texts of ASCII and Latin-1 letters the pieces are runs of letters, in lower case, and runs of
    other signs; of all other texts, and those with apostrophes, what stands between ASCII white
    space. That keeps composed characters, contractions and signs of other scripts whole."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        if self.tokenizer.get_vocab_size(with_added_tokens=True) > 1 << 16:
            raise ValueError("ids over 16 bits")
        added = self.tokenizer.get_added_tokens_decoder()
        if any(t.normalized or t.single_word or t.lstrip or t.rstrip for t in added.values()):
            raise ValueError("added tokens must be found in the text as it is")
        self.added = {t.content.encode("utf-8"): pack("<H", i) for i, t in added.items()}
        self.marks = re.compile(b"(" + b"|".join(re.escape(x) for x in sorted(self.added, key=len, reverse=True)) + b")") if added else None
        self.known, self.merge = _Remembered(self.one), self.tokenizer.model.tokenize

    def pieces(self, text: bytes) -> list[bytes]:
        if self.marks and (parts := self.marks.split(text))[1:]:
            return [p for k, part in enumerate(parts) for p in ([part] if k % 2 else self.plain_pieces(part))]
        return self.plain_pieces(text)

    @staticmethod
    def plain_pieces(text: bytes) -> list[bytes]:
        return text.split() if text.translate(None, _PLAIN) else _PIECE.findall(text.lower())

    def fresh(self, pieces: list[bytes]) -> dict[bytes, bytes]:
        """A run of letters is one word of the model; the library's whole chain tells the others."""
        out, rest, merge = {}, [], self.merge
        for p in pieces:
            if p in self.added:
                out[p] = self.added[p]
            elif _LETTERS.fullmatch(p):
                ids = [t.id for t in merge(p.decode("utf-8").lower().encode("utf-8").decode("latin-1").translate(_SHOWN))]
                out[p] = pack(f"<{len(ids)}H", *ids)
            else:
                rest.append(p)
        for k in range(0, len(rest), 2000):
            out |= self._by_offsets(rest[k : k + 2000])
        return out

    def one(self, piece: bytes) -> bytes:
        if piece.isalpha() and piece.islower() and piece not in self.added:
            ids = [t.id for t in self.merge(piece.decode("ascii"))]
            return pack(f"<{len(ids)}H", *ids)
        return self.fresh([piece])[piece]

    def _by_offsets(self, pieces: list[bytes]) -> dict[bytes, bytes]:
        texts = [w.decode("utf-8") for w in pieces]
        starts = np.cumsum([0, *(len(x) + 1 for x in texts)])
        got = self.tokenizer.encode(" ".join(texts), add_special_tokens=False)
        ids = np.array(got.ids, dtype="<u2")
        cuts = np.searchsorted(np.array([a for a, _ in got.offsets], dtype=np.int64), starts)
        return {w: ids[a:b].tobytes() for w, a, b in zip(pieces, cuts, cuts[1:], strict=False)}

    def batch(self, texts: list[bytes]) -> Iterator[bytes]:
        split, known = [self.pieces(text) for text in texts], self.known
        odd = [words for text, words in zip(texts, split, strict=True) if text.translate(None, _PLAIN)]
        if odd and (new := set().union(*odd).difference(known)):
            for piece, ids in self.fresh(sorted(new)).items():
                known.keep(piece, ids)
        for words in split:
            yield b"".join(map(known.__getitem__, words))
        known.passing.clear()


def _encoder(path: str) -> WordEncoder:
    if path not in _workers:
        _workers[path] = WordEncoder(path)
    return _workers[path]


def _tokenised(path: str, end_id: int):
    def run(batches):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        encoder, shard, start, end = _encoder(path), TaskContext.get().partitionId(), 0, np.array([end_id], "<u2").tobytes()
        for batch in batches:
            for k in range(0, batch.num_rows, 1024):
                part = batch.slice(k, 1024)
                ids = [x + end for x in encoder.batch(part.column(1).to_pylist())]
                sizes = np.array([len(x) // 2 for x in ids], dtype=np.int64)
                starts = start + np.cumsum(sizes) - sizes
                start += int(sizes.sum())
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(np.full(len(ids), shard, np.int32)), pa.array(starts), pa.array(ids, pa.binary())], names=["doc_id", "shard", "start", "ids"])

    return run


def _counted(batches):
    total = np.zeros(1 << 16, np.int64)
    for batch in batches:
        for x in batch.column(0).to_pylist():
            total += np.bincount(np.frombuffer(x, "<u2"), minlength=1 << 16)
    ids = np.flatnonzero(total)
    yield pa.RecordBatch.from_arrays([pa.array(ids.astype(np.int64)), pa.array(total[ids])], names=["id", "n"])


def _blocked(ids: list[int], counts: list[int], block_ids: int):
    def run(batches):
        table = rans.Table(ids, counts)
        held: list[tuple] = []
        size = 0

        def flush():
            docs, shard, starts, data = zip(*held, strict=True)
            joined = np.frombuffer(b"".join(data), "<u2")
            row = [pa.array([shard[0]], pa.int32()), pa.array([starts[0]], pa.int64()), pa.array([len(joined)], pa.int64()), pa.array([list(docs)], pa.list_(pa.int64())), pa.array([[len(x) // 2 for x in data]], pa.list_(pa.int64())), pa.array([rans.encode(joined, table)], pa.binary())]
            return pa.RecordBatch.from_arrays(row, names=["shard", "start", "n_ids", "doc_ids", "doc_sizes", "block"])

        for batch in batches:
            for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                follows = held and held[-1][1] == row[1] and held[-1][2] + len(held[-1][3]) // 2 == row[2]
                if held and (not follows or size + len(row[3]) // 2 > block_ids):
                    yield flush()
                    held, size = [], 0
                held.append(row)
                size += len(row[3]) // 2
        if held:
            yield flush()

    return run


_BLOCK_SCHEMA = "shard int, start long, n_ids long, doc_ids array<long>, doc_sizes array<long>, block binary"


def write_tokens(docs: DataFrame, tokenizer_path: str, end_id: int, path: str, block_ids: int = BLOCK_IDS) -> None:
    """Encodes every whole text of `docs` (doc_id, text; null: empty) and writes the ids, each
    document's followed by `end_id`, in ascending doc_id order (equal ids by a hash of the text,
    then the text; null ids first).

    The dataset at `path` has `table` (id, count: the frequencies of all ids of all documents) and
    `blocks` (a row a block: shard, start in the shard, doc_ids, doc_sizes, and the block's bytes
    by rans.encode). It is written by Spark's own writer, so any shared store holds it. A lost task
    is redone as it was. Shards are ranges of doc_id; a text is encoded once."""
    spark = docs.sparkSession
    ship_package(spark)
    scratch = Scratch(spark, "tokens")
    tie = F.xxhash64("text")
    base = id_and_text(docs)
    ordered = base.repartitionByRange(partitions(spark, base), F.col("doc_id"), tie).sortWithinPartitions("doc_id", tie, "text")
    rows = ordered.select("doc_id", F.col("text").cast("binary").alias("text"))
    tokens = scratch.put(rows.mapInArrow(_tokenised(tokenizer_path, end_id), "doc_id long, shard int, start long, ids binary"), "tokens")
    # as many rows as the vocabulary has ids at most
    counts = tokens.select("ids").mapInArrow(_counted, "id long, n long").groupBy("id").agg(F.sum("n").alias("n")).orderBy("id").collect()
    ids, ns = [r["id"] for r in counts], [r["n"] for r in counts]
    spark.createDataFrame(list(zip(ids, ns, strict=True)), "id long, n long").coalesce(1).write.parquet(f"{path}/table")
    tokens.mapInArrow(_blocked(ids, ns, block_ids), _BLOCK_SCHEMA).write.option("compression", "uncompressed").parquet(f"{path}/blocks")
    scratch.drop("tokens")


def _read(ids: list[int], counts: list[int]):
    def run(batches):
        table = rans.Table(ids, counts)
        for batch in batches:
            for shard, start, docs, sizes, block in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                got, ends = rans.decode(block, table).astype("<u4"), np.cumsum(sizes)
                cut = [got[e - n : e].tobytes() for e, n in zip(ends.tolist(), sizes, strict=True)]
                columns = [pa.array(docs, pa.int64()), pa.array([shard] * len(docs), pa.int32()), pa.array(start + ends - np.array(sizes)), pa.array(cut, pa.binary())]
                yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "shard", "start_in_shard", "ids"])

    return run


def _read_some(ids: list[int], counts: list[int], lo: int, hi: int):
    def run(batches):
        table = rans.Table(ids, counts)
        for batch in batches:
            for docs, sizes, block in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                ends = np.cumsum(sizes).tolist()
                wanted = [k for k, i in enumerate(docs) if i is not None and lo <= i <= hi]
                if not wanted:
                    continue
                first, stop = ends[wanted[0]] - sizes[wanted[0]], ends[wanted[-1]]
                mark = rans.mark_of(block, first)
                got, at = rans.decode(block, table, mark, stop).astype("<u4"), rans.start_of(block, mark)
                cut = [got[ends[k] - sizes[k] - at : ends[k] - at].tobytes() for k in wanted]
                yield pa.RecordBatch.from_arrays([pa.array([docs[k] for k in wanted], pa.int64()), pa.array(cut, pa.binary())], names=["doc_id", "ids"])

    return run


def read_range(spark: SparkSession, path: str, lo: int, hi: int) -> DataFrame:
    """doc_id and ids of the documents whose doc_id is lo to hi. Only blocks that have some are read, and each
    is decoded from the checkpoint before its first wanted document to the end of its last."""
    ship_package(spark)
    counts = spark.read.parquet(f"{path}/table").orderBy("id").collect()
    blocks = spark.read.schema(_BLOCK_SCHEMA).parquet(f"{path}/blocks").filter(F.exists("doc_ids", lambda i: i.between(lo, hi)))
    return blocks.select("doc_ids", "doc_sizes", "block").mapInArrow(_read_some([r["id"] for r in counts], [r["n"] for r in counts], lo, hi), "doc_id long, ids binary")


def _digested(batches):
    for batch in batches:
        ids = batch.column(3).to_pylist()
        columns = [*batch.columns[:3], pa.array([len(x) // 4 for x in ids], pa.int64()), pa.array([zlib.crc32(x) for x in ids], pa.int64())]
        yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "shard", "start_in_shard", "n_tokens", "ids_crc32"])


def _read_digests(ids, counts):
    read = _read(ids, counts)
    return lambda batches: _digested(read(batches))


def read_tokens(spark: SparkSession, path: str, digests: bool = False) -> DataFrame:
    """doc_id, start (ids of all documents before it), then ids (little-endian 32-bit, as binary) or,
    with `digests`, n_tokens and ids_crc32. Blocks are decoded in parallel; a damaged one raises."""
    ship_package(spark)
    counts = spark.read.parquet(f"{path}/table").orderBy("id").collect()
    ids, ns = [r["id"] for r in counts], [r["n"] for r in counts]
    blocks = spark.read.schema(_BLOCK_SCHEMA).parquet(f"{path}/blocks")
    # a row a shard, of 256 MB of input or more
    sizes = blocks.groupBy("shard").agg(F.sum("n_ids").alias("n")).orderBy("shard").collect()
    bases, total = [], 0
    for r in sizes:
        bases.append((r["shard"], total))
        total += r["n"]
    body = blocks.select("shard", "start", "doc_ids", "doc_sizes", "block")
    if digests:
        rows = body.mapInArrow(_read_digests(ids, ns), "doc_id long, shard int, start_in_shard long, n_tokens long, ids_crc32 long")
    else:
        rows = body.mapInArrow(_read(ids, ns), "doc_id long, shard int, start_in_shard long, ids binary")
    base = spark.createDataFrame(bases, "shard int, base long")
    rest = ["n_tokens", "ids_crc32"] if digests else ["ids"]
    return rows.join(F.broadcast(base), "shard").select("doc_id", (F.col("base") + F.col("start_in_shard")).alias("start"), *rest)
