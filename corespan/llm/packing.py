"""Packing tokenised documents into fixed windows with the sum-of-squares rule."""

from __future__ import annotations

import sys
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .scratch import small_batches, stored

WINDOW = 2048
END_ID = 1
#: Documents that one packer sees, in order.  Each packer leaves a few windows unfilled.
SHARD_DOCS = 32768
#: Files up to which their places are broadcast (about 100 bytes each).
BROADCAST_FILES = 100_000
#: Words whose ids a worker remembers.
CACHE_WORDS = 600_000
#: Punctuation that may be encoded apart from the letters before it (an apostrophe may not).
TAIL = "!\"#$%&()*+,-./:;<=>?@[\\]^_`{|}~"
#: Up to here letters are the same in every version of Unicode, and composed already.
LATIN_END = "\u024f"
PIECE_FIELDS = "start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint"


def tokenizer_path() -> str:
    from corespan import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def byte_letters() -> dict[int, str]:
    """How the tokenizer's model writes bytes: printable ones as themselves, others as the
    letters from U+0100 on, in order.  For str.translate over Latin-1 text."""
    printable = [*range(33, 127), *range(161, 173), *range(174, 256)]
    others = [i for i in range(256) if i not in set(printable)]
    return {b: chr(256 + i) for i, b in enumerate(others)}


class WordEncoder:
    """Ids of texts as little-endian 32-bit integers, by way of their parts between blanks.

    The tokenizer never joins across white space, nor letters with what follows them, and
    lowers its input.  So ids of a text are those of its parts put together, and those of a
    part of letters and punctuation are those of the two.  Letters of Latin scripts go to the
    tokenizer's model at once, as what comes before it only lowers them; anything else goes
    through the whole tokenizer."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.model, self.letters = self.tokenizer.model, byte_letters()
        self.parts: dict[str, bytes] = {}

    def plain(self, word: str) -> bytes:
        return array("I", self.tokenizer.encode(word, add_special_tokens=False).ids).tobytes()

    def learn(self, fresh: set[str]) -> None:
        parts, tokenize, letters = self.parts, self.model.tokenize, self.letters
        for word in fresh:
            if not word.isascii() and max(word) > LATIN_END:
                parts[word] = self.plain(word)
                continue
            low = word.lower()
            stem = low.rstrip(TAIL)
            if not stem.isalpha():
                parts[word] = self.plain(word)
                continue
            ids = parts.get(stem)
            if ids is None:
                mapped = stem if stem.isascii() else stem.encode().decode("latin-1").translate(letters)
                parts[stem] = ids = array("I", [t.id for t in tokenize(mapped)]).tobytes()
            if len(stem) < len(low):
                tail = low[len(stem) :]
                if tail not in parts:
                    parts[tail] = self.plain(tail)
                ids += parts[tail]
            parts[word] = ids

    def encode(self, texts: list[str]) -> list[bytes]:
        cut = [t.replace("\n", " ").split(" ") for t in texts]
        fresh = set().union(*cut).difference(self.parts)
        if len(self.parts) + len(fresh) > CACHE_WORDS:
            self.parts = {}
            fresh = set().union(*cut)
        self.learn(fresh)
        look = self.parts.__getitem__
        return [b"".join(map(look, p)) for p in cut]


def pieces(docs: DataFrame, path: str, keep: list[str], window: int = WINDOW, end_id: int = END_ID) -> DataFrame:
    """Columns ``keep`` of docs and a row for each piece of a document: as many whole windows
    as it fills, then what is left.  Ids are the tokenizer's and ``end_id``."""
    end = np.array([end_id], dtype="<u4").tobytes()
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.select(*keep).schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        held = sys.__dict__.setdefault("_corespan_encoders", {})  # lives as long as the worker
        if path not in held:
            held[path] = WordEncoder(path)
        encoder = held[path]
        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                part = batch.slice(lo, 256)
                texts = [t or "" for t in part.column("text").to_pylist()]
                row, out = [], []
                for i, ids in enumerate(encoder.encode(texts)):
                    ids += end
                    n = len(ids) // 4
                    for a in range(0, n, window):
                        piece = ids[4 * a : 4 * (a + window)]
                        row.append(i)
                        out.append((a, len(piece) // 4, zlib.crc32(piece), n))
                take = pa.array(row, pa.int64())
                cols = zip(*out, strict=True)
                yield pa.RecordBatch.from_arrays([part.column(c).take(take) for c in keep] + [pa.array(c, pa.int64()) for c in cols], names=[*keep, "start", "length", "ids_crc32", "doc_tokens"])

    return docs.select(*keep, "text").mapInArrow(run, f"{fields}, {PIECE_FIELDS}")


def sum_of_squares(lengths: np.ndarray, window: int = WINDOW) -> tuple[np.ndarray, np.ndarray]:
    """Window number and offset of each piece, placed online.

    ``level[f]`` counts the open windows filled to f.  A piece goes to the fill (or a new
    window) for which the sum of squared counts over partial fills grows least: leaving a
    fill of count c saves 2c-1, reaching one of count d costs 2d+1, and full windows don't
    count.  Ties go to the fullest window; among equal fills to the last opened."""
    level = np.zeros(window + 1, dtype=np.int64)
    open_at: list[list[int]] = [[] for _ in range(window + 1)]
    number, offset = np.empty(len(lengths), np.int64), np.empty(len(lengths), np.int64)
    opened = 0
    for i, size in enumerate(lengths.tolist()):
        if size >= window:
            number[i], offset[i], opened = opened, 0, opened + 1
            continue
        after = 2 * level[size:] + 1  # cost of the fill that each of 0 .. window-size leads to
        after[-1] = 0  # full
        before = level[: window - size + 1]
        cost = np.where(before > 0, after - 2 * before + 1, np.iinfo(np.int64).max)
        cost[0] = after[0]  # a new window
        fill = window - size - int(cost[::-1].argmin())
        if fill:
            k = open_at[fill].pop()
            level[fill] -= 1
        else:
            k, opened = opened, opened + 1
        number[i], offset[i] = k, fill
        fill += size
        if fill < window:
            level[fill] += 1
            open_at[fill].append(k)
    return number, offset


def pack(docs: DataFrame, path: str | None = None, window: int = WINDOW, end_id: int = END_ID, shard_docs: int = SHARD_DOCS, by_file_order: bool = False) -> DataFrame:
    """doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset for each piece.

    Documents are dealt to packers by a hash of the row, and packed in the order of another
    hash, so that neither a hot source nor the order of files matters.  With
    ``by_file_order`` (for docs read straight from Parquet) packers take consecutive rows, in
    the order of the files' names and of rows in them, wherever one file ends.  Null and empty texts are ``end_id`` alone; documents longer than
    a window are cut; repeated rows are packed each; an empty table gives no rows; further
    columns are ignored."""
    path = path or tokenizer_path()
    small_batches(docs)
    files = docs.inputFiles() if by_file_order else []
    if files:
        rows = docs.select("doc_id", "text", F.col("_metadata.file_name").alias("file"), F.col("_metadata.row_index").alias("row"))
        sizes = rows.groupBy("file").agg(F.count(F.lit(1)).alias("n"))
        before = sizes.select("file", F.coalesce(F.sum("n").over(Window.orderBy("file").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
        rows = rows.join(F.broadcast(before) if len(files) <= BROADCAST_FILES else before, "file").withColumn("place", F.col("before") + F.col("row"))
        rows = rows.select("doc_id", "text", "place", F.format_string("%012d", F.floor(F.col("place") / shard_docs)).alias("shard"))
    else:
        shards = max(1, -(-docs.count() // shard_docs))
        key = F.xxhash64("doc_id", "text")
        rows = docs.select("doc_id", "text", key.alias("place")).withColumn("shard", F.format_string("%012d", F.pmod(F.hash("place"), F.lit(shards))))
    table = stored(pieces(rows, path, ["doc_id", "shard", "place"], window, end_id), "pieces")
    names = table.groupBy("shard").agg(F.count(F.lit(1)).alias("n"))
    first = names.select("shard", (F.row_number().over(Window.orderBy("shard")) - 1).alias("shard_number"))
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(part: pa.Table) -> pa.Table:
        part = part.sort_by([(c, "ascending") for c in ("place", "doc_id", "start", "ids_crc32")])
        number, offset = sum_of_squares(part["length"].to_numpy(), window)
        return part.drop_columns(["place"]).append_column("number", pa.array(number)).append_column("offset", pa.array(offset))

    packed = table.groupBy("shard").applyInArrow(run, f"doc_id {kind}, shard string, {PIECE_FIELDS}, number bigint, offset bigint")
    return packed.join(first, "shard").select("doc_id", "start", "length", "ids_crc32", "doc_tokens", (F.col("shard_number") * (1 << 32) + F.col("number")).alias("sequence_id"), "offset")
