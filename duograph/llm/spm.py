"""SentencePiece encoding and decoding; giant documents by a max-plus parallel scan.

Texts up to ``GIANT`` characters go through the library.  A longer text is cut into chunks of fixed length.  A boundary
state says how far a piece reaches over a cut and, for BPE models, which piece it is.  Every chunk yields a transfer
matrix from entry states to exit states; matrices combine in the max-plus semiring, which is associative, so neighbours
are combined ``FAN`` at a time, level by level, until a document has few.  From the top the states on the best path are
handed down: a group that knows where its path comes in and goes out gives every member its entry and exit state.  Then
every chunk is backtraced on its own.  No group holds more than FAN matrices, however long the document.

Weights depend on the model's kind.  Unigram: a piece's score.  BPE: zero where two neighbouring pieces are what merging
would leave of their joint text, minus infinity elsewhere; exactly one path survives, the one that merging gives, so the
ids equal the library's.  Where no piece spans a word's start, a chunk's inner words go through the library and only its
two rims enter the matrix.

Null texts count as empty and have no ids; repeated rows and null ids are encoded row by row; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import lru_cache, reduce

import pandas as pd
import pyarrow as pa
import sentencepiece
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from duograph.llm.common import durable, text_of

GIANT = 1 << 16
CHUNK = 1 << 14
#: Neighbouring matrices that one group combines.
FAN = 16
SPACE = "▁"
State = tuple[int, int]


def default_model() -> str:
    from duograph import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def _field(data: bytes, want: int) -> bytes | int | None:
    """The last value of a field in a protocol-buffer message."""
    i, found = 0, None

    def number(i: int) -> tuple[int, int]:
        x = shift = 0
        while True:
            x |= (data[i] & 127) << shift
            shift, i = shift + 7, i + 1
            if data[i - 1] < 128:
                return x, i

    while i < len(data):
        tag, i = number(i)
        kind = tag & 7
        if kind == 0:
            value, i = number(i)
        elif kind == 2:
            n, i = number(i)
            value, i = data[i : i + n], i + n
        else:
            n = 8 if kind == 1 else 4
            value, i = data[i : i + n], i + n
        if tag >> 3 == want:
            found = value
    return found


class Model:
    """A SentencePiece file with what the scan needs beside the library."""

    def __init__(self, path: str):
        self.sp = sp = sentencepiece.SentencePieceProcessor(model_file=path)
        raw = sp.serialized_model_proto()
        #: 1 unigram, 2 BPE; fixed values of the file format.
        self.kind = _field(_field(raw, 2) or b"", 3) or 1
        rule = _field(raw, 3) or b""
        self.prefix = _field(rule, 3) != 0
        self.plain = _field(rule, 1) == b"identity" and _field(rule, 4) == 0
        self.id, self.score, self.bytes = {}, {}, {}
        for i in range(sp.get_piece_size()):
            piece = sp.id_to_piece(i)
            if sp.is_byte(i):
                self.bytes[int(piece[3:5], 16)] = i
            elif not (sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i)):
                self.id[piece], self.score[i] = i, sp.get_score(i)
        self.longest = max(map(len, self.id))
        self.words_stand = not any(SPACE in p.lstrip(SPACE) for p in self.id)
        self.name = {v: k for k, v in self.id.items()}
        self.unknown_score = min(self.score.values(), default=0.0) - 10.0
        self.fits = lru_cache(1 << 16)(self._fits)

    def merge(self, text: str) -> list[str]:
        """Plain merging of a short text, best score first, leftmost among equals."""
        parts = list(text)
        while len(parts) > 1:
            best = max(((self.score[self.id[a + b]], -k) for k, (a, b) in enumerate(zip(parts, parts[1:])) if a + b in self.id), default=None)
            if best is None:
                return parts
            k = -best[1]
            parts[k : k + 2] = [parts[k] + parts[k + 1]]
        return parts

    def _fits(self, left: str, right: str) -> bool:
        return self.merge(left + right) == ([left, right] if left else [right])

    def arcs(self, s: str, at: int) -> list[str]:
        """Pieces that start here; a character that is no piece stands for itself."""
        found = [s[at : at + n] for n in range(1, min(self.longest, len(s) - at) + 1) if s[at : at + n] in self.id]
        return found if found and len(found[0]) == 1 else [s[at], *found]

    def weight(self, left: str, piece: str) -> float | None:
        if self.kind == 2:
            return 0.0 if self.fits(left, piece) else None
        return self.score[self.id[piece]] if piece in self.id else self.unknown_score

    def ids_of(self, piece: str) -> list[int]:
        if piece in self.id:
            return [self.id[piece]]
        return [self.bytes[b] for b in piece.encode("utf-8", "surrogatepass")] if self.bytes else [self.sp.unk_id()]

    def walk(self, s: str, begin: dict[tuple[int, str], float], stop: int):
        """Best score of every (place, last piece) with place >= stop, and from where each was reached."""
        open_, back, out = {}, {}, {}
        for key, v in begin.items():
            (out if key[0] >= stop else open_.setdefault(key[0], {}))[key if key[0] >= stop else key[1]] = v
        for at in range(min(open_, default=stop), stop):
            here = open_.pop(at, None)
            if not here:
                continue
            for piece in self.arcs(s, at):
                end = at + len(piece)
                for last, v in here.items():
                    w = self.weight(last, piece)
                    if w is None:
                        continue
                    keep = piece if self.kind == 2 else ""
                    if self.words_stand and end < len(s) and s[end] == SPACE and s[end - 1] != SPACE:
                        keep = ""
                    where = out if end >= stop else open_.setdefault(end, {})
                    key = (end, keep)
                    slot = key if end >= stop else keep
                    if v + w > where.get(slot, float("-inf")):
                        where[slot] = v + w
                        back[key] = (at, last, piece)
        return out, back

    def path(self, s: str, begin: tuple[int, str], end: tuple[int, str]) -> list[str]:
        _, back = self.walk(s, {begin: 0.0}, end[0] if end[0] > begin[0] else begin[0])
        out, key = [], end
        while key != begin:
            at, last, piece = back[key]
            out.append(piece)
            key = (at, last)
        return out[::-1]

    def breaks(self, s: str, lo: int, hi: int) -> tuple[int, int] | None:
        """First and last word start strictly inside: places where every path must end a piece."""
        if not self.words_stand:
            return None
        first = next((i for i in range(lo, hi) if i and s[i] == SPACE and s[i - 1] != SPACE), None)
        last = next((i for i in range(hi - 1, lo - 1, -1) if i and s[i] == SPACE and s[i - 1] != SPACE), None)
        return None if first is None else (first, last)

    def inner(self, s: str, lo: int, hi: int) -> list[int]:
        """Whole words by the library; the text starts with a word's space, which the dummy prefix gives back."""
        return self.sp.encode(s[lo + 1 : hi].replace(SPACE, " ")) if hi > lo else []

    def entries(self, s: str, at: int) -> list[tuple[int, str]]:
        """States that may hold at a cut: how far a piece that started before it reaches, and the piece."""
        if at == 0:
            return [(0, "")]
        found = {}
        for start in range(max(0, at - self.longest), at):
            for piece in self.arcs(s, start):
                end = start + len(piece)
                if end >= at:
                    stands = self.words_stand and end < len(s) and s[end] == SPACE and s[end - 1] != SPACE
                    found[(end, piece if self.kind == 2 and not stands else "")] = None
        return list(found)

    def transfer(self, s: str, lo: int, hi: int) -> dict[tuple, dict[tuple, float]]:
        """Max-plus matrix of the chunk [lo, hi) of s; the rest of s is context."""
        cut = self.breaks(s, lo + self.longest, hi) if hi - lo > 4 * self.longest and self.plain and self.prefix else None
        if cut is None or cut[0] == cut[1]:
            return {e: self.walk(s, {e: 0.0}, hi)[0] for e in self.entries(s, lo)}
        a, z = cut
        mid = sum(self.score.get(i, 0.0) for i in self.inner(s, a, z)) if self.kind == 1 else 0.0
        tail = self.walk(s, {(z, ""): 0.0}, hi)[0]
        out = {}
        for e in self.entries(s, lo):
            head = self.walk(s, {e: 0.0}, a)[0].get((a, ""))
            if head is not None:
                out[e] = {k: head + mid + v for k, v in tail.items()}
        return out

    def trace(self, s: str, lo: int, hi: int, begin: tuple[int, str], end: tuple[int, str]) -> list[int]:
        cut = self.breaks(s, lo + self.longest, hi) if hi - lo > 4 * self.longest and self.plain and self.prefix else None
        spell = lambda x, y: [i for p in self.path(s, x, y) for i in self.ids_of(p)]
        if cut is None or cut[0] == cut[1]:
            return spell(begin, end)
        a, z = cut
        return spell(begin, (a, "")) + self.inner(s, a, z) + spell((z, ""), end)


def product(a: dict, b: dict) -> dict:
    """Max-plus product of two transfer matrices; states are absolute places, so they meet by name."""
    out: dict = {}
    for e, row in a.items():
        best: dict = {}
        for m, v in row.items():
            for x, w in b.get(m, {}).items():
                if v + w > best.get(x, float("-inf")):
                    best[x] = v + w
        if best:
            out[e] = best
    return out


def settle(matrices: list[dict], begin: tuple = (0, ""), end: tuple | None = None) -> list[tuple[tuple, tuple]]:
    """Entry and exit state of every matrix on the best path from ``begin`` to ``end``, or to the best end."""
    value, back = {begin: 0.0}, []
    for m in matrices:
        now, choice = {}, {}
        for e, v in value.items():
            for x, w in m.get(e, {}).items():
                if v + w > now.get(x, float("-inf")):
                    now[x], choice[x] = v + w, e
        back.append(choice)
        value = now
    state = max(value, key=value.get) if end is None else end
    out = []
    for choice in reversed(back):
        out.append((choice[state], state))
        state = choice[state]
    return out[::-1]


MATRIX = "doc long, chunk int, i long, ip string, o long, op string, v double"
STATES = "doc long, chunk int, i long, ip string, o long, op string"


def unpacked(x: pd.DataFrame) -> list[tuple[int, dict]]:
    """(number, matrix) in order from rows of MATRIX."""
    found: dict[int, dict] = {}
    for n, i, ip, o, op, v in zip(x["chunk"], x["i"], x["ip"], x["o"], x["op"], x["v"]):
        found.setdefault(n, {}).setdefault((i, ip), {})[(o, op)] = v
    return sorted(found.items())


def combined(table: DataFrame) -> DataFrame:
    """One matrix for every FAN neighbours of a document."""

    def run(x: pd.DataFrame) -> pd.DataFrame:
        m = reduce(product, [m for _, m in unpacked(x)])
        doc, n = x["doc"].iloc[0], int(x["chunk"].iloc[0]) // FAN
        return pd.DataFrame([(doc, n, *e, *o, v) for e, row in m.items() for o, v in row.items()], columns=["doc", "chunk", "i", "ip", "o", "op", "v"])

    return table.groupBy("doc", F.floor(F.col("chunk") / FAN).alias("part")).applyInPandas(run, MATRIX)


def states(table: DataFrame, most: int) -> DataFrame:
    """Entry and exit state of every chunk, for matrices of documents with up to ``most`` chunks."""

    def rows(x: pd.DataFrame, begin: tuple, end: tuple | None) -> pd.DataFrame:
        own = unpacked(x)
        path = settle([m for _, m in own], begin, end)
        return pd.DataFrame([(x["doc"].iloc[0], n, *e, *o) for (n, _), (e, o) in zip(own, path)], columns=["doc", "chunk", "i", "ip", "o", "op"])

    def top(x: pd.DataFrame) -> pd.DataFrame:
        return rows(x, (0, ""), None)

    def inside(x: pd.DataFrame) -> pd.DataFrame:
        f = x.iloc[0]
        return rows(x, (f["bi"], f["bip"]), (f["bo"], f["bop"]))

    levels = [table]
    while most > FAN:
        levels.append(durable(combined(levels[-1])))
        most = -(-most // FAN)
    known = levels.pop().groupBy("doc").applyInPandas(top, STATES)
    for level in reversed(levels):
        above = known.toDF("doc", "part", "bi", "bip", "bo", "bop")
        met = level.withColumn("part", F.floor(F.col("chunk") / FAN).cast("int")).join(above, ["doc", "part"])
        known = met.groupBy("doc", "part").applyInPandas(inside, STATES)
    return known


_MODELS: dict[str, Model] = {}


def model(path: str) -> Model:
    if path not in _MODELS:
        _MODELS[path] = Model(path)
    return _MODELS[path]


def escaped(m: Model, text: str) -> str:
    return ((SPACE if m.prefix else "") + text).replace(" ", SPACE) if text else ""


PIECES = "doc_id long, doc long, chunk int, at long, lo int, hi int, text string"


def chunks(docs: DataFrame, path: str, size: int) -> DataFrame:
    """Rows of chunks with context on both sides; doc names the row within the run."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = model(path)
        for b in batches:
            for doc_id, doc, t in zip(*(b.column(i) for i in range(3))):
                s = escaped(m, t.as_py())
                rows = []
                for n, c in enumerate(range(0, len(s), size)):
                    left, right = max(0, c - 2 * m.longest), min(len(s), c + size + 2 * m.longest)
                    rows.append((doc_id.as_py(), doc.as_py(), n, left, c - left, min(len(s), c + size) - left, s[left:right]))
                    if len(rows) == 16:
                        yield _batch(rows)
                        rows = []
                if rows:
                    yield _batch(rows)

    def _batch(rows: list[tuple]) -> pa.RecordBatch:
        types = [pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.int32(), pa.string()]
        names = ["doc_id", "doc", "chunk", "at", "lo", "hi", "text"]
        return pa.record_batch([pa.array(c, k) for c, k in zip(zip(*rows), types)], names)

    return docs.mapInArrow(run, PIECES)


def encode_giants(docs: DataFrame, path: str, size: int = CHUNK) -> DataFrame:
    """doc_id, doc, ids of giant texts by the scan."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.monotonically_increasing_id().alias("doc"), text_of().alias("text"))
    parts = durable(chunks(rows, path, size).repartition("doc", "chunk"))

    def matrices(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        m = model(path)
        for b in batches:
            out = []
            for doc, n, at, lo, hi, s in zip(b["doc"], b["chunk"], b["at"], b["lo"], b["hi"], b["text"]):
                for (e, ep), row in m.transfer(s, lo, hi).items():
                    # the cut before the first chunk is the start itself
                    out += [(doc, n, e + at, ep, x + at, xp, v) for (x, xp), v in row.items()]
            yield pd.DataFrame(out, columns=["doc", "chunk", "i", "ip", "o", "op", "v"])

    def traced(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        m = model(path)
        for b in batches:
            ids = [
                m.trace(s, lo, hi, (i - at, ip), (o - at, op))
                for at, lo, hi, s, i, ip, o, op in zip(b["at"], b["lo"], b["hi"], b["text"], b["i"], b["ip"], b["o"], b["op"])
            ]
            yield pd.DataFrame({"doc_id": b["doc_id"], "doc": b["doc"], "chunk": b["chunk"], "ids": ids})

    most = (parts.agg(F.max("chunk")).first()[0] or 0) + 1
    table = parts.select("doc", "chunk", "at", "lo", "hi", "text").mapInPandas(matrices, MATRIX)
    out = parts.join(states(durable(table) if most > FAN else table, most), ["doc", "chunk"]).mapInPandas(traced, "doc_id long, doc long, chunk int, ids array<int>")
    return out.groupBy("doc").agg(
        F.first("doc_id").alias("doc_id"), F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("chunk", "ids"))), lambda x: x["ids"])).alias("ids")
    )


SLICE = 64


def _encoder(path: str, decoded: bool):
    """Batches (doc_id, text or ids) to (doc_id, ids) and, if asked for, what decoding the ids gives back; small batches
    go out as they are ready, so a worker never holds the ids of a whole input batch."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = model(path)
        for b in batches:
            for i in range(0, b.num_rows, SLICE):
                part = b.slice(i, SLICE)
                have = part.column(1).to_pylist()
                ids = have if pa.types.is_list(part.column(1).type) else m.sp.encode(have, num_threads=1)
                columns = [part.column(0), pa.array(ids, pa.list_(pa.int32()))]
                if decoded:
                    back = [m.sp.decode(x) if x else "" for x in ids]
                    columns += [pa.array(list(map(len, back)), pa.int64()), pa.array([hashlib.md5(x.encode("utf-8", "surrogatepass")).hexdigest() for x in back])]
                yield pa.record_batch(columns, ["doc_id", "ids", "decoded_chars", "decoded_md5"][: len(columns)])

    return run, "doc_id long, ids array<int>" + (", decoded_chars long, decoded_md5 string" if decoded else "")


def _encoded(docs: DataFrame, path: str, giant: int, size: int, decoded: bool) -> DataFrame:
    whole = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of().alias("text"))
    small = whole.where(F.length("text") <= giant).mapInArrow(*_encoder(path, decoded))
    large = encode_giants(whole.where(F.length("text") > giant), path, size).select("doc_id", "ids")
    return small.unionByName(large.mapInArrow(*_encoder(path, True)) if decoded else large)


def encode(docs: DataFrame, path: str | None = None, giant: int = GIANT, size: int = CHUNK) -> DataFrame:
    """doc_id, ids for every row."""
    return _encoded(docs, path or default_model(), giant, size, False)


def decode(encoded: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, text of rows with ids."""
    path = path or default_model()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = model(path)
        for b in batches:
            for i in range(0, b.num_rows, 256):
                part = b.slice(i, 256)
                texts = [m.sp.decode(x) if x else "" for x in part.column(1).to_pylist()]
                yield pa.record_batch([part.column(0), pa.array(texts, pa.string())], ["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, text string")


def encode_report(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, n_tokens, ids, decoded_chars, decoded_md5: the ids and what decoding them gives back."""
    encoded = _encoded(docs, path or default_model(), GIANT, CHUNK, True)
    return encoded.select("doc_id", F.size("ids").cast("long").alias("n_tokens"), "ids", "decoded_chars", "decoded_md5")
