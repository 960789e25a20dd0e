"""Byte-level BPE encoding and decoding of whole texts.

A text up to ``CHUNK`` characters is one chunk. Longer ones are cut into
overlapping chunks whose rows are pre-tokenised in parallel; as a pre-token
depends only on the text from its start on, two chunks that share one boundary
in their overlap agree on all that follow, so the text's boundaries are stitched
there. Then the pieces between boundaries are encoded, each distinct piece
once, and the ids are decoded by joining the tokens' bytes.
"""

from __future__ import annotations

import base64
import hashlib
from bisect import bisect_left
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nnscope.llm.common import table, text_or_empty

#: Characters of a chunk and of the overlap behind it.
CHUNK = 1 << 16
OVERLAP = 1 << 10
#: Distinct pieces whose ids a task remembers; the table is emptied when full.
REMEMBERED = 300_000
LONG = 64


class Codec:
    """Ids of a text, and bytes of ids, under tiktoken ranks and a pattern."""

    def __init__(self, ranks_file: str, pattern: str, remembered: int = REMEMBERED):
        import regex
        import tiktoken

        with open(ranks_file, "rb") as lines:
            ranks = {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, lines)}
        self.bytes_of = {rank: token for token, rank in ranks.items()}
        # One piece is encoded at a time, so the library's own splitting is switched off by a pattern that takes all.
        self.encode_piece = tiktoken.Encoding("pieces", pat_str=r"(?s:.+)", mergeable_ranks=ranks, special_tokens={}).encode_ordinary
        self.pattern = regex.compile(pattern)
        self.known: dict[str, bytes] = {}
        self.remembered = remembered

    def boundaries(self, text: str, start: int = 0) -> np.ndarray:
        """Starts of the pieces, and the end of the last."""
        spans = [m.start() for m in self.pattern.finditer(text)]
        return np.array([*spans, len(text)], np.int64) + start

    def pieces(self, text: str) -> list[str]:
        return self.pattern.findall(text)

    def encode_pieces(self, pieces: list[str]) -> bytes:
        """Ids as little-endian unsigned 32-bit integers."""
        known = self.known
        try:
            return b"".join(map(known.__getitem__, pieces))
        except KeyError:
            pass
        if len(known) > self.remembered:
            known.clear()
        out = []
        for piece in pieces:
            ids = known.get(piece)
            if ids is None:
                ids = np.array(self.encode_piece(piece), "<u4").tobytes()
                if len(piece) <= LONG:
                    known[piece] = ids
            out.append(ids)
        return b"".join(out)

    def encode(self, text: str) -> bytes:
        return self.encode_pieces(self.pieces(text))

    def decode(self, ids: bytes) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, np.frombuffer(ids, "<u4").tolist()))


def stitch(chunks: list[np.ndarray], codec: Codec, text: str) -> np.ndarray:
    """Boundaries of ``text`` from those of its overlapping chunks.

    ``chunks[k]`` starts at ``k * CHUNK`` and its last entry is the chunk's end.
    A boundary near a chunk's end is not sure, as the text behind it is cut
    off: a piece counts once another begins behind it within the chunk. Where
    two chunks share no sure boundary, the text is pre-tokenised from the last
    sure one on.
    """
    done = chunks[0] if len(chunks) == 1 else chunks[0][:-2]
    for k, after in enumerate(chunks[1:], 1):
        after = after if k == len(chunks) - 1 else after[:-2]
        shared = done[np.isin(done, after, assume_unique=True)]
        if not len(shared):
            at = int(done[-1]) if len(done) else 0
            return np.concatenate([done[:-1], codec.boundaries(text[at:], at)])
        done = np.concatenate([done[: bisect_left(done, shared[0])], after[bisect_left(after, shared[0]) :]])
    return done


def encode(docs: DataFrame, ranks_file: str, pattern: str, id_col: str = "doc_id", text_col: str = "text", digests: bool = False) -> DataFrame:
    """``id_col``, ``n_tokens``, ``ids`` (binary, little-endian unsigned 32-bit) and ``decoded`` (binary) of every row.

    ``digests`` gives ``ids_sha256`` and ``decoded_sha256`` in place of the two
    binaries. Null or empty texts have no ids; rows with equal or null ids give
    a row each; columns other than these two are not read; an empty table gives
    an empty result.
    """
    names = ["ids_sha256", "decoded_sha256"] if digests else ["ids", "decoded"]
    kind = docs.schema[id_col].dataType.simpleString()
    value = "string" if digests else "binary"
    out = f"`{id_col}` {kind}, n_tokens long, {names[0]} {value}, {names[1]} {value}"
    arrow = pa.string() if digests else pa.binary()

    def rows(ids_column: pa.Array, encoded: list[bytes], codec: Codec) -> pa.RecordBatch:
        decoded = [codec.decode(x) for x in encoded]
        show = (lambda x: hashlib.sha256(x).hexdigest()) if digests else (lambda x: x)
        return pa.RecordBatch.from_arrays(
            [ids_column, pa.array([len(x) // 4 for x in encoded], pa.int64()), pa.array(map(show, encoded), arrow), pa.array(map(show, decoded), arrow)],
            [id_col, "n_tokens", *names],
        )

    def slices(batch: pa.RecordBatch, size: int = 256) -> Iterator[pa.RecordBatch]:
        return (batch.slice(i, size) for i in range(0, batch.num_rows, size))

    def short(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = Codec(ranks_file, pattern)
        for batch in batches:
            for part in slices(batch):
                yield rows(part.column(0), [codec.encode(t.as_py()) for t in part.column(1)], codec)

    def pre(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = Codec(ranks_file, pattern)
        for batch in batches:
            for part in slices(batch, 16):
                found = [codec.boundaries(t.as_py(), k.as_py() * CHUNK) for k, t in zip(part.column("chunk"), part.column("part"))]
                yield pa.RecordBatch.from_arrays([part.column("row"), part.column("chunk"), part.column("id"), part.column("whole"), pa.array(found, pa.list_(pa.int64()))], ["row", "chunk", "id", "whole", "found"])

    def long(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = Codec(ranks_file, pattern)
        for batch in batches:
            for part in slices(batch, 1):
                text = part.column("whole")[0].as_py()
                marks = stitch([np.array(x["found"].as_py(), np.int64) for x in part.column("chunks")[0].values], codec, text).tolist()
                yield rows(part.column("id"), [codec.encode_pieces([text[a:b] for a, b in zip(marks, marks[1:])])], codec)

    texts = docs.select(F.col(id_col).alias("id"), text_or_empty(text_col).alias("text"))
    one = texts.where(F.length("text") <= CHUNK).mapInArrow(short, out)
    chunks = (
        texts.where(F.length("text") > CHUNK)
        .withColumn("row", F.monotonically_increasing_id())
        .withColumn("chunk", F.explode(F.sequence(F.lit(0), F.floor((F.length("text") - 1) / CHUNK).cast("int"))))
        .select(
            "row", "chunk", "id",
            F.when(F.col("chunk") == 0, F.col("text")).alias("whole"),
            F.substring(F.col("text"), F.col("chunk") * CHUNK + 1, F.lit(CHUNK + OVERLAP)).alias("part"),
        )
        .repartition("row", "chunk")
        .mapInArrow(pre, f"row long, chunk int, id {kind}, whole string, found array<long>")
        .groupBy("row")
        .agg(F.max_by("id", F.col("chunk") == 0).alias("id"), F.max("whole").alias("whole"), F.sort_array(F.collect_list(F.struct("chunk", "found"))).alias("chunks"))
    )
    return one.unionByName(chunks.select("id", "whole", "chunks").mapInArrow(long, out))


def op9_bpe_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    from nnscope import _tokenizer_assets as tokenizers

    docs = table(spark, sf_dir, "documents")
    return encode(docs, tokenizers.path("byte_bpe_50k.tiktoken"), tokenizers.PATTERN, digests=True)
