"""Byte-level BPE encoding by a rank file, and decoding back to the bytes."""

from __future__ import annotations

import base64
import hashlib
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from setdist.llm.common import id_and_text
from setdist.runtime import ship_package

#: Characters after which a longer text is cut at the next safe place.
PIECE = 1 << 18
#: Between a character that isn't white space and one that is, no match of the usual split patterns
#: goes on: a match is white space alone, or one leading space and then none.
SAFE = re.compile(r"(?<=\S)(?=\s)")

_encodings: dict = {}


def encoding(rank_path: str, pattern: str):
    """The library's encoding of a local rank file without special tokens, and ids as text by id."""
    key = (rank_path, pattern)
    if key not in _encodings:
        import tiktoken

        with open(rank_path, "rb") as lines:
            ranks = {base64.b64decode(token): int(rank) for token, rank in (x.split() for x in lines if x.strip())}
        _encodings[key] = tiktoken.Encoding("local_ranks", pat_str=pattern, mergeable_ranks=ranks, special_tokens={}), [str(i) for i in range(max(ranks.values()) + 1)]
    return _encodings[key]


def pieces(text: str, size: int = PIECE) -> list[str]:
    """The text cut at safe places, each piece of `size` characters or as many more as it takes."""
    if len(text) <= size:
        return [text]
    out, at = [], 0
    while len(text) - at > size and (found := SAFE.search(text, at + size)):
        out.append(text[at : found.start()])
        at = found.start()
    return [*out, text[at:]]


def ids_of(text: str, enc) -> list[int]:
    parts = pieces(text)
    return enc.encode_ordinary(text) if len(parts) == 1 else [i for part in parts for i in enc.encode_ordinary(part)]


def _encoded(rank_path: str, pattern: str, with_ids: bool):
    def run(batches):
        enc, names = encoding(rank_path, pattern)
        for batch in batches:
            for k in range(0, batch.num_rows, 512):
                part, rows = batch.slice(k, 512), []
                for text in part.column(1).to_pylist():
                    ids = ids_of(text, enc)
                    listed = ",".join(map(names.__getitem__, ids)).encode("ascii")
                    rows.append((len(ids), hashlib.sha256(listed).hexdigest(), hashlib.sha256(enc.decode_bytes(ids)).hexdigest(), ids if with_ids else None))
                n, a, b, ids = zip(*rows, strict=True)
                columns = [part.column(0), pa.array(n, pa.int64()), pa.array(a, pa.string()), pa.array(b, pa.string())]
                names_ = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
                if with_ids:
                    columns, names_ = [*columns, pa.array(ids, pa.list_(pa.int32()))], [*names_, "ids"]
                yield pa.RecordBatch.from_arrays(columns, names=names_)

    return run


def encode_documents(docs: DataFrame, rank_path: str, pattern: str, with_ids: bool = False) -> DataFrame:
    """Per row of `docs`: doc_id, n_tokens, ids_sha256 (of the decimal ids joined by commas),
    decoded_sha256 (of the bytes that the ids decode to), and the ids if asked for. Whole texts; a
    null text counts as empty and has no ids. Repeated rows are encoded each. Other columns are not
    read. Nothing is shuffled; texts over PIECE characters are cut where no match can go on."""
    ship_package(docs.sparkSession)
    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * with_ids
    return id_and_text(docs).mapInArrow(_encoded(rank_path, pattern, with_ids), schema)


def _decoded(rank_path: str, pattern: str):
    def run(batches):
        enc, _ = encoding(rank_path, pattern)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([enc.decode_bytes(x or []) for x in batch.column(1).to_pylist()], pa.binary())], names=["doc_id", "bytes"])

    return run


def decode_documents(tokens: DataFrame, rank_path: str, pattern: str) -> DataFrame:
    """doc_id and the raw bytes of its ids, whether they are UTF-8 or not; null ids give none."""
    ship_package(tokens.sparkSession)
    return tokens.select(F.col("doc_id").cast("long"), F.col("ids").cast("array<int>")).mapInArrow(_decoded(rank_path, pattern), "doc_id long, bytes binary")
