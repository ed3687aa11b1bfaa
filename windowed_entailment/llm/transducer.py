"""SentencePiece encoding and decoding by weighted finite-state transducers (operator 5).

Three transducers are compiled from a model file and composed lazily with each input, in the tropical semiring:

* normaliser N: writes the blank mark for each blank and, if the model says so, one before the text;
* pieces P: from each position an arc per vocabulary piece that matches (weight: minus its score) and, for a
  character that no piece covers, an arc that writes its byte pieces;
* merges M, whose states are the last piece: an arc from piece a to piece b has weight 0 if the merge order of
  the model leaves the string ab cut into exactly a, b, and infinity if it does not.

For models trained by pair merges, a sequence of pieces is the model's segmentation if and only if all neighbours
agree under M, so N o P o M has one path of finite weight: its shortest path. For unigram models M is left out and the
shortest path is the best segmentation. With M the path of finite weight is
searched depth first, longest arcs first; without M shortest distances are relaxed position by position.

No piece holds a blank mark after another character (checked when compiling), so paths part at blanks, and the best
path of each chunk between blanks is kept in a bounded cache.

Decoding inverts the arcs: pieces give their text, runs of byte pieces their bytes (bad UTF-8 gives U+FFFD), blank
marks become blanks, and the mark that N put in front is dropped.

Edge cases: a null or empty text has no pieces; unpaired surrogates cannot occur in a Spark string; texts of any
length are encoded whole; repeated rows give repeated rows; further columns are ignored.
"""

from __future__ import annotations

import hashlib
import struct
from array import array

from windowed_entailment import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from .common import per_text, table

MODEL = _tokenizer_assets.path("piece_bpe_32k.model")
BLANK = "▁"
CACHE, PAIRS = 700_000, 1_000_000
_compiled: dict[str, Transducer] = {}


def _fields(data: bytes):
    """(field number, value) of a protocol buffer message."""
    at = 0

    def varint():
        nonlocal at
        n = shift = 0
        while True:
            b = data[at]
            at += 1
            n |= (b & 127) << shift
            shift += 7
            if b < 128:
                return n

    while at < len(data):
        key = varint()
        kind = key & 7
        if kind == 0:
            yield key >> 3, varint()
        elif kind == 2:
            n = varint()
            yield key >> 3, data[at : at + n]
            at += n
        else:
            n = 4 if kind == 5 else 8
            yield key >> 3, data[at : at + n]
            at += n


class Transducer:
    NORMAL, UNKNOWN, CONTROL, DEFINED, UNUSED, BYTE = 1, 2, 3, 4, 5, 6

    def __init__(self, path: str):
        with open(path, "rb") as f:
            model = list(_fields(f.read()))
        self.text, self.cost, self.bytes, self.piece, self.kind = [], {}, [0] * 256, {}, []
        self.merges, self.prefix, self.unknown = False, True, 0
        for number, value in model:
            if number == 1:
                entry = dict(_fields(value))
                name, kind = entry.get(1, b"").decode(), entry.get(3, self.NORMAL)
                i = len(self.text)
                self.text.append(name)
                self.kind.append(kind)
                if kind in (self.NORMAL, self.DEFINED):
                    self.piece[name] = i
                    self.cost[name] = -struct.unpack("<f", entry.get(2, b"\0\0\0\0"))[0]
                elif kind == self.BYTE:
                    self.bytes[int(name[1:-1], 16)] = i
                elif kind == self.UNKNOWN:
                    self.unknown = i
            elif number == 2:
                self.merges = dict(_fields(value)).get(3, 1) == 2
            elif number == 3:
                spec = dict(_fields(value))
                self.prefix = bool(spec.get(3, 1))
                if spec.get(2):
                    raise ValueError("the model has a character map; only identity normalisation is compiled")
                if spec.get(4, 1):
                    raise ValueError("the model removes blanks; only models that keep them are compiled")
        if any(BLANK in p.lstrip(BLANK) for p in self.piece):
            raise ValueError("a piece holds a blank mark after another character")
        self.longest = max(map(len, self.piece))
        self.arcs = {p for p in self.piece if not self.merges or self._whole(p)}
        self.reach: dict[str, int] = {}  # the longest arc by its first two characters
        for p in self.arcs:
            self.reach[p[:2]] = max(self.reach.get(p[:2], 1), len(p))
        self.pairs: dict[tuple[str, str], bool] = {}
        self.kept: dict[str, bytes] = {}

    def agree(self, a: str, b: str) -> bool:
        """Whether M has a finite arc: the merge order cuts ab into a and b."""
        got = self.pairs.get((a, b))
        if got is None:
            if len(self.pairs) > PAIRS:
                self.pairs.clear()
            got = self.pairs[a, b] = self._merged(a, b)
        return got

    def _merged(self, a: str, b: str) -> bool:
        """Runs the merges of ab and stops as soon as one crosses the cut."""
        parts, cost, border = list(a + b), self.cost, len(a)
        while len(parts) > 1:
            best, where = None, -1
            for i in range(len(parts) - 1):
                c = cost.get(parts[i] + parts[i + 1])
                if c is not None and (best is None or c < best):
                    best, where = c, i
            if best is None:
                return len(parts) == 2 and border == 1
            if where == border - 1:
                return False
            parts[where : where + 2] = [parts[where] + parts[where + 1]]
            if where < border:
                border -= 1
        return False

    def path(self, chunk: str) -> list[int]:
        """Piece ids of the shortest path through N o P o M for a chunk."""
        if chunk in self.arcs:
            return [self.piece[chunk]]
        out: list[int] = []
        for p in self._merge_path(chunk) if self.merges else self._best_path(chunk):
            i = self.piece.get(p)
            if i is not None:
                out.append(i)
            else:
                out += [self.bytes[b] for b in p.encode("utf-8", "surrogatepass")]
        return out

    def _merge_path(self, chunk: str) -> list[str]:
        """The one path of finite weight, depth first with the longest arcs first.

        Every path without an infinite arc is the segmentation of the prefix that it covers, so a position can be
        reached by one such path only, and one that led nowhere need not be tried again.
        """
        n, arcs, reach, pairs = len(chunk), self.arcs, self.reach, self.pairs
        path: list[str] = []
        dead: set[int] = set()
        at, size = 0, min(reach.get(chunk[:2], 1), n)
        while at < n:
            before = path[-1] if path else None
            found = None
            while size:
                end = at + size
                p = chunk[at:end]
                if (p in arcs or size == 1) and end not in dead:
                    if before is None or before not in arcs or p not in arcs:
                        ok = True
                    else:
                        ok = pairs.get((before, p))
                        if ok is None:
                            ok = self.agree(before, p)
                    if ok:
                        found = p
                        break
                size -= 1
            if found is not None:
                path.append(found)
                at += size
                size = min(reach.get(chunk[at : at + 2], 1), n - at)
            else:
                if not path:
                    raise ValueError(f"no path of finite weight for {chunk[:60]!r}")
                dead.add(at)
                size = len(path.pop())
                at -= size
                size -= 1
        return path

    def _best_path(self, chunk: str) -> list[str]:
        """Tropical shortest distances, relaxed position by position."""
        n, cost = len(chunk), self.cost
        distance, last = [0.0] + [float("inf")] * n, [""] * (n + 1)
        for end in range(1, n + 1):
            for start in range(max(0, end - self.longest), end):
                p = chunk[start:end]
                c = cost.get(p, 1e3 if end - start == 1 else None)  # 1e3: byte arc, no piece covers the character
                if c is not None and distance[start] + c < distance[end]:
                    distance[end], last[end] = distance[start] + c, p
        path, at = [], n
        while at:
            path.append(last[at])
            at -= len(last[at])
        return path[::-1]

    def _whole(self, p: str) -> bool:
        """Whether the merge order builds the piece from its characters."""
        parts, cost = list(p), self.cost
        while len(parts) > 1:
            ranked = [(c, i) for i in range(len(parts) - 1) if (c := cost.get(parts[i] + parts[i + 1])) is not None]
            if not ranked:
                return False
            _, i = min(ranked)
            parts[i : i + 2] = [parts[i] + parts[i + 1]]
        return True

    def encode(self, text: str) -> bytes:
        """Little-endian UINT32 piece ids of a text."""
        if not text:
            return b""
        kept, out = self.kept, []
        written = text.replace(" ", BLANK)
        parts = ((BLANK if self.prefix else "") + written).split(BLANK)
        if parts[0]:
            out.append(self._ids(parts[0], kept))
        run = ""
        for part in parts[1:]:
            run += BLANK
            if part:
                out.append(self._ids(run + part, kept))
                run = ""
        if run:
            out.append(self._ids(run, kept))
        return b"".join(out)

    def _ids(self, chunk: str, kept: dict) -> bytes:
        got = kept.get(chunk)
        if got is None:
            got = array("I", self.path(chunk)).tobytes()
            if len(chunk) < 64 and len(kept) < CACHE:  # full: frequent chunks came early
                kept[chunk] = got
        return got

    def decode(self, ids: bytes) -> str:
        text, kind, out, raw = self.text, self.kind, [], bytearray()
        for i in memoryview(ids).cast("I"):
            if kind[i] == self.BYTE:
                raw.append(int(text[i][1:-1], 16))
                continue
            if raw:
                out.append(raw.decode("utf-8", "replace"))
                raw.clear()
            if kind[i] != self.CONTROL:
                out.append(text[i])
        if raw:
            out.append(raw.decode("utf-8", "replace"))
        got = "".join(out).replace(BLANK, " ")
        return got[1:] if self.prefix and got[:1] == " " else got


def transducer(path: str) -> Transducer:
    if path not in _compiled:
        _compiled[path] = Transducer(path)
    return _compiled[path]


def encode_documents(docs: DataFrame, path: str = MODEL) -> DataFrame:
    """doc_id, ids ARRAY<INT>: the operator's own output."""

    def run(texts):
        t = transducer(path)
        return [[list(memoryview(t.encode(x)).cast("I")) for x in texts]]

    return per_text(docs.select("doc_id", "text"), run, "ids array<int>")


def digests(docs: DataFrame, path: str = MODEL) -> DataFrame:
    """doc_id, n_ids, ids_sha256 (little-endian UINT32), decoded_chars, decoded_sha256, exact (decoding gives the text)."""

    def run(texts):
        t, rows = transducer(path), []
        for x in texts:
            ids = t.encode(x)
            back = t.decode(ids)
            rows.append((len(ids) // 4, hashlib.sha256(ids).hexdigest(), len(back), hashlib.sha256(back.encode()).hexdigest(), back == x))
        return [list(x) for x in zip(*rows)]

    return per_text(docs.select("doc_id", "text"), run, "n_ids bigint, ids_sha256 string, decoded_chars bigint, decoded_sha256 string, exact boolean")


def op5_sentencepiece_transducer(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(table(spark, sf_dir, "documents"))
