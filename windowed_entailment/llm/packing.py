"""Best-fit packing with certified bounds (operator 10).

Documents become token ids and a final 0; longer ones than a sequence are cut (the first piece takes the rest). Pieces
of full length fill a sequence each. The others are dealt by hash to groups of bounded size; each group packs by
best-fit decreasing and computes lower bounds from dual-feasible functions. A group whose bin count equals
its bound is certified optimal and stays. Groups with a gap exchange documents: what lies in their bins that are not
full is pooled, dealt anew, packed and bounded again, until all are certified or a round saves no bin.

Token ids come from the tokenizers library with byte_bpe_50k.json as it stands, special strings included: a text is cut at
those first. The parts between are cut before blanks that a visible character follows; the pre-tokeniser always starts
a token there, so the ids of a chunk do not depend on its surroundings. A slice's unknown chunks are encoded in one call,
and short ones kept in a cache of bounded size.

Edge cases: a null or empty text is the single id 0; rows that repeat are packed as often as they occur; doc_id may
be null; texts of any length are tokenised whole; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

import os
import re
import zlib
from array import array

import numpy as np
import pandas as pd
from windowed_entailment import _tokenizer_assets
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import checkpoint, per_text, table

LENGTH = 2048
GROUP_PIECES = 20_000
CACHE = 600_000  # chunks of up to 32 characters: some 120 MB
TOKENIZER = _tokenizer_assets.path("byte_bpe_50k.json")
_encoders: dict[str, Encoder] = {}
_WIDE = re.compile(r" (?=\s|$)").search


class _Kept(dict):
    """Chunk (its blank in front left out) -> ids, of bounded size; once full, what came early stays: the frequent ones."""

    def __init__(self, make, size: int):
        super().__init__()
        self.make, self.size = make, size

    def __missing__(self, part: str) -> bytes:
        ids = self.make(" " + part)
        if len(self) < self.size and len(part) <= 32:
            self[part] = ids
        return ids


class Encoder:
    """Text -> little-endian UINT32 ids.

    A chunk passes the library's pre-tokeniser as its pattern, and the library's BPE model reads the parts in the
    alphabet of bytes: the same calls that the library makes inside, without an object per chunk (a test compares both).
    """

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a worker has one core
        from tokenizers import Tokenizer, pre_tokenizers

        tokenizer = Tokenizer.from_file(path)
        self.ids_of_special = {t.content: array("I", [i]).tobytes() for i, t in tokenizer.get_added_tokens_decoder().items()}
        self.special = re.compile("(" + "|".join(map(re.escape, sorted(self.ids_of_special, key=len, reverse=True))) + ")") if self.ids_of_special else None
        shown = pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False).pre_tokenize_str
        self.alphabet = {ord(c): shown(c)[0][0] for c in map(chr, range(128))}  # what the library shows for each byte
        for c in map(chr, (*range(128, 2048, 64), *range(128, 192), *range(2048, 65536, 4096), *range(65536, 1114112, 262144))):
            if not 0xD800 <= ord(c) < 0xE000:
                self.alphabet |= dict(zip(c.encode(), shown(c)[0][0]))
        self.parts, self.tokenize = regex.compile(_tokenizer_assets.PATTERN).findall, tokenizer.model.tokenize
        self.kept = _Kept(self.chunk, CACHE)

    def chunk(self, chunk: str) -> bytes:
        word = chunk.rstrip(".,;:!?")
        if (word[1:] if word[:1] == " " else word).isalpha():  # letters, and letters before stops: the pattern's parts are plain
            parts = [word, chunk[len(word) :]] if len(word) < len(chunk) else [chunk]
        else:
            parts = self.parts(chunk)
        return array("I", [t.id for w in parts for t in self.tokenize(w.encode("utf-8", "surrogatepass").decode("latin-1").translate(self.alphabet))]).tobytes()

    def ids(self, text: str) -> bytes:
        if self.special and (parts := self.special.split(text))[1:]:
            return b"".join([self.ids_of_special[p] if i % 2 else self._plain(p) for i, p in enumerate(parts)])
        return self._plain(text)

    def _plain(self, text: str) -> bytes:
        first, *rest = text.split(" ")
        if not _WIDE(text):
            return (self.chunk(first) if first else b"") + b"".join(map(self.kept.__getitem__, rest))
        out, own = [], first  # the chunk so far
        for part in rest:
            if part and not part[0].isspace():
                out.append(own)
                own = " " + part
            else:  # more white space follows: no cut here
                own += " " + part
        return b"".join([self.kept[c[1:]] if c[:1] == " " else self.chunk(c) for c in [*out, own] if c])


def encoder(path: str) -> Encoder:
    if path not in _encoders:
        _encoders[path] = Encoder(path)
    return _encoders[path]


def cut(n: int, length: int) -> list[tuple[int, int]]:
    """(start, length) of the pieces of n tokens: whole sequences, and before them what is left."""
    first = n - (n - 1) // length * length
    return [(0, first), *((s, length) for s in range(first, n, length))]


def pieces(docs: DataFrame, length: int = LENGTH, path: str = TOKENIZER) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32."""

    def run(texts):
        out = []
        for text in texts:
            ids = encoder(path).ids(text) + b"\0\0\0\0"
            out.append([{"piece": i, "start": s, "length": n, "ids_crc32": zlib.crc32(ids[4 * s : 4 * (s + n)])} for i, (s, n) in enumerate(cut(len(ids) // 4, length))])
        return [out]

    made = per_text(docs.select("doc_id", "text"), run, "pieces array<struct<piece:int,start:bigint,length:bigint,ids_crc32:bigint>>")
    return made.select("doc_id", F.explode("pieces").alias("p")).select("doc_id", "p.*")


def lower_bound(sizes: np.ndarray, capacity: int) -> int:
    """The largest bound of two families of dual-feasible functions, from the counts by size."""
    n = np.bincount(sizes, minlength=capacity + 1).astype(np.int64)
    size = np.arange(capacity + 1)
    count, volume = np.cumsum(n), np.cumsum(n * size)
    best = -(-int(volume[-1]) // capacity)
    # threshold family: above capacity - x an item counts whole, below x not at all
    x = np.arange(1, capacity // 2 + 1)
    whole = count[-1] - count[capacity - x]
    middle = volume[capacity - x] - volume[x - 1]
    best = max(best, int((whole + -(-middle // capacity)).max()))
    # rounding family: with k + 1 equal parts, what is no multiple of a part rounds down to k-ths
    for k in range(1, 33):
        parts = (k + 1) * size
        value = np.where(parts % capacity == 0, size * k, parts // capacity * capacity)  # in units of 1 / (k * capacity)
        best = max(best, -(-int((n * value).sum()) // (k * capacity)))
    return best


def best_fit_decreasing(sizes: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray, int]:
    """(bin, offset) of each item and the number of bins."""
    bins, offsets = np.zeros(len(sizes), np.int64), np.zeros(len(sizes), np.int64)
    open_bins: list[list[int]] = [[] for _ in range(capacity + 1)]  # by free space
    free = 0  # bit f is set if a bin with f free is open
    n = 0
    for i in np.argsort(-sizes, kind="stable").tolist():
        s = int(sizes[i])
        above = free >> s
        if above:
            f = s + ((above & -above).bit_length() - 1)
            b = open_bins[f].pop()
            if not open_bins[f]:
                free &= ~(1 << f)
        else:
            f, b = capacity, n
            n += 1
        bins[i], offsets[i] = b, capacity - f
        if f > s:
            open_bins[f - s].append(b)
            free |= 1 << (f - s)
    return bins, offsets, n


def _pack_group(capacity: int):
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["length", "uid"], ascending=[False, True], ignore_index=True)
        sizes = pdf["length"].to_numpy(np.int64)
        bins, offsets, n = best_fit_decreasing(sizes, capacity)
        used = np.bincount(bins, sizes, n)
        gap = n - lower_bound(sizes, capacity)
        return pd.DataFrame({"uid": pdf["uid"], "length": sizes, "part": pdf["part"], "bin": bins, "offset": offsets, "settled": (gap == 0) | (used[bins] == capacity)})

    return run


def pack(items: DataFrame, capacity: int = LENGTH, group: int = GROUP_PIECES) -> DataFrame:
    """uid, length (below capacity) -> uid, sequence_id, offset."""
    done, pool, held = None, items.select("uid", "length"), None
    for r in range(120):  # the round's number must fit into a sequence id; a round that saves no bin ends it long before
        n = pool.count()
        if not n:
            break
        parts = -(-n // group)
        dealt = pool.withColumn("part", F.pmod(F.xxhash64("uid", F.lit(r)), F.lit(parts)))
        packed = checkpoint(dealt.groupBy("part").applyInPandas(_pack_group(capacity), "uid bigint, length bigint, part bigint, bin bigint, offset bigint, settled boolean"))
        named = packed.select("uid", "length", "settled", "offset", (F.lit(r + 1) * (1 << 56) + F.col("part") * (1 << 24) + F.col("bin")).alias("sequence_id"))
        if held is not None and named.select("sequence_id").distinct().count() >= held.select("sequence_id").distinct().count():
            break
        kept = named.where("settled")
        done = kept if done is None else done.unionByName(kept)
        held = named.where("not settled")
        pool = held.select("uid", "length")
        if parts == 1:
            break
    out = held if done is None else done.unionByName(held)
    return (items.limit(0).selectExpr("uid", "uid AS sequence_id", "length AS offset") if out is None else out.select("uid", "sequence_id", "offset"))


def pack_documents(docs: DataFrame, length: int = LENGTH) -> DataFrame:
    """One row per piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset."""
    rows = checkpoint(pieces(docs, length).withColumn("uid", F.monotonically_increasing_id()))
    placed = pack(rows.where(F.col("length") < length), length)
    whole = rows.where(F.col("length") == length).withColumn("sequence_id", -F.col("uid") - 1).withColumn("offset", F.lit(0).cast("long"))
    return rows.where(F.col("length") < length).join(placed, "uid").unionByName(whole).select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


def op10_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(table(spark, sf_dir, "documents"))


def pack_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents, placed; edge cases as in the module's docstring."""
    return pack_documents(docs)
