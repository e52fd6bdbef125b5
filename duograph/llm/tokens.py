"""Byte-level BPE through the tokenizers library, with whole words remembered."""

from __future__ import annotations

import os
import re
from functools import cached_property

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: White space of any kind, and that which is neither a blank nor a line break.
WHITE, OTHER = r"[\s\x0b\x1c-\x1f\x{85}\p{Z}]", r"[\t\x0b\f\r\x1c-\x1f\x{85}\x{a0}\x{1680}\x{2000}-\x{200a}\p{Zl}\p{Zp}\x{202f}\x{205f}\x{3000}]"
#: A word with the white space before it, cut before ASCII white space alone.  No pre-token of a byte-level BPE goes from a visible character to white
#: space, so a cut before white space after a visible character changes no token.
PART = re.compile(r"\s*\S+(?:(?![ \t\n\r\x0b\f])\s+\S*)*|\s+\Z")
#: White space before a blank or a line break, or other white space in front: such texts are cut by PART, all others at every blank and line break.
RUN = rf"{WHITE}[ \n]|^{OTHER}"
#: A piece that the library gets on its own: empty but for a line break in front, or with other white space.
ODD = rf"(?s)^\n?$|^{OTHER}|.{WHITE}"
#: A word of plain letters with one mark after it, which a byte-level BPE always encodes apart.
MARKED = r"^\n?[A-Za-z\x{c0}-\x{d6}\x{d8}-\x{f6}\x{f8}-\x{24f}]+[.,;:!?]$"
#: Pieces that are remembered, and pieces that the library gets in one text.
REMEMBERED, JOINT = 1_500_000, 50_000


def _spans(begin: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The places begin .. begin + size - 1 of every span in a row."""
    ends = np.cumsum(size, dtype=np.int64)
    return np.repeat((begin - (ends - size)).astype(np.int32), size) + np.arange(ends[-1] if len(ends) else 0, dtype=np.int32)


class _Memory:
    """Ids of pieces in flat arrays.  A piece that starts with a line break stands for itself, any other for a blank and
    itself.  Pieces are found by their hash, of which ``hashes`` is in order, and compared as a whole.  A full memory
    keeps the pieces that it was asked for again."""

    def __init__(self, lib):
        self.lib = lib
        self.words, self.ids = pa.array([], pa.string()), np.empty(0, np.uint32)
        self.begin, self.size, self.again = np.empty(0, np.int32), np.empty(0, np.int32), np.empty(0, bool)
        self.hashes, self.place = np.empty(0, np.int64), np.empty(0, np.int32)

    def places(self, asked: pa.Array) -> np.ndarray:
        """Places of distinct pieces in ``begin`` and ``size``; those that are new are learned."""
        at = self._find(asked)
        if len(self.words) and len(self.words) + 2 * np.count_nonzero(at < 0) > REMEMBERED:
            self.again[at[at >= 0]] = True
            self._keep(np.flatnonzero(self.again))
            at = self._find(asked)
        self.again[at[at >= 0]] = True
        fresh = np.flatnonzero(at < 0)
        if len(fresh):
            at[fresh] = self._learn(asked.take(pa.array(fresh)))
        return at

    def _find(self, asked: pa.Array) -> np.ndarray:
        """Places, or -1."""
        if not len(self.words) or not len(asked):
            return np.full(len(asked), -1, np.int32)
        h = self._hashed(asked)
        order = np.argsort(h)
        i = np.empty(len(h), np.int64)
        i[order] = np.minimum(np.searchsorted(self.hashes, h[order]), len(self.hashes) - 1)
        at = self.place[i]
        same = pc.equal(self.words.take(pa.array(at)), asked).to_numpy(zero_copy_only=False)
        return np.where(same, at, np.int32(-1))

    @staticmethod
    def _hashed(words: pa.Array) -> np.ndarray:
        return np.fromiter(map(hash, words.to_numpy(zero_copy_only=False)), np.int64, len(words))

    def _learn(self, new: pa.Array) -> np.ndarray:
        marked = pc.match_substring_regex(new, MARKED)
        with_mark = new.filter(marked)
        alone = new.filter(pc.invert(marked))
        plain = pa.concat_arrays([alone, pc.utf8_slice_codeunits(with_mark, 0, -1)]).dictionary_encode()
        at = self._find(plain.dictionary)
        fresh = np.flatnonzero(at < 0)
        order, ids, size = self._encoded(plain.dictionary.take(pa.array(fresh)))
        fresh = fresh[order]
        at[fresh] = self._add(plain.dictionary.take(pa.array(fresh)), ids, size)
        at = at[plain.indices.to_numpy()]
        bare = at[len(alone) :]
        # the ids of the bare words, each with its mark's after them
        size = self.size[bare]
        ids = np.insert(self.ids[_spans(self.begin[bare], size)], np.cumsum(size), self.marks[pc.index_in(pc.utf8_slice_codeunits(with_mark, -1), pa.array(list(".,;:!?"))).to_numpy()])
        out, is_marked = np.empty(len(new), np.int32), marked.to_numpy(zero_copy_only=False)
        out[~is_marked], out[is_marked] = at[: len(alone)], self._add(with_mark, ids, size + 1)
        return out

    def _add(self, words: pa.Array, ids: np.ndarray, size: np.ndarray) -> np.ndarray:
        first, h = len(self.words), self._hashed(words)
        self.begin = np.concatenate((self.begin, (len(self.ids) + np.cumsum(size) - size).astype(np.int32)))
        self.size, self.ids = np.concatenate((self.size, size.astype(np.int32))), np.concatenate((self.ids, ids.astype(np.uint32)))
        self.again = np.concatenate((self.again, np.zeros(len(words), bool)))
        self.words = pa.concat_arrays([self.words, words])
        order = np.argsort(h)
        i = np.searchsorted(self.hashes, h[order])
        self.hashes, self.place = np.insert(self.hashes, i, h[order]), np.insert(self.place, i, order + first)
        return np.arange(first, first + len(words), dtype=np.int32)

    def _keep(self, who: np.ndarray) -> None:
        words, size = self.words.take(pa.array(who)), self.size[who]
        ids = self.ids[_spans(self.begin[who], size)]
        self.__init__(self.lib)
        self._add(words, ids, size)

    @cached_property
    def marks(self) -> np.ndarray:
        return np.array([self.lib.encode(x, add_special_tokens=False).ids[0] for x in ".,;:!?"], np.uint32)

    def _encoded(self, pieces: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """An order of the pieces, their ids in a row in that order, and how many each has.  Pieces without white space
        inside go through the library many to a text: a lead starts a token, and no token holds another one."""
        odd = pc.match_substring_regex(pieces, ODD).to_numpy(zero_copy_only=False)
        line = pc.starts_with(pieces, "\n").to_numpy(zero_copy_only=False)
        who, ids, size = [], [], []
        for lead, group in ((" ", ~odd & ~line), ("\n", ~odd & line)):
            every = np.flatnonzero(group)
            for i in range(0, len(every), JOINT):
                some = every[i : i + JOINT]
                text = pc.binary_join(pa.ListArray.from_arrays(pa.array([0, len(some)], pa.int32()), pieces.take(pa.array(some))), " " if lead == " " else "")[0].as_py()
                found = np.array(self.lib.encode_batch_fast([" " + text if lead == " " else text], add_special_tokens=False)[0].ids, np.uint32)
                starts = np.flatnonzero(self.leads[lead][found])
                if len(starts) == len(some):
                    who.append(some), ids.append(found), size.append(np.diff(starts, append=len(found)))
                else:
                    odd[some] = True
        rest = np.flatnonzero(odd)
        if len(rest):
            texts = [w if w[:1] == "\n" else " " + w for w in pieces.take(pa.array(rest)).to_pylist()]
            own = [e.ids for e in self.lib.encode_batch_fast(texts, add_special_tokens=False)]
            who.append(rest), ids.append(np.array([x for e in own for x in e], np.uint32)), size.append(np.array(list(map(len, own)), np.int64))
        if not who:
            return np.empty(0, np.int64), np.empty(0, np.uint32), np.empty(0, np.int64)
        return np.concatenate(who), np.concatenate(ids), np.concatenate(size)

    @cached_property
    def leads(self) -> dict[str, np.ndarray]:
        """By id: does its string start with this lead?"""
        names = [(i, w) for w, i in self.lib.get_vocab().items()]
        found = {}
        for lead in (" ", "\n"):
            sign = self.lib.encode(lead, add_special_tokens=False).tokens[0]
            found[lead] = np.zeros(max(i for i, _ in names) + 1, bool)
            found[lead][[i for i, w in names if w.startswith(sign)]] = True
        return found


class Encoder:
    """Whole-text ids equal to the library's; each distinct word is encoded once while the memory holds it."""

    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.lib = Tokenizer.from_file(path)
        self.lib.encode_special_tokens = True  # their strings are ordinary text in a document
        self.memory, self.parts = _Memory(self.lib), {}

    def encode_column(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """All texts' ids in a row, and how many each text has.  Only distinct pieces are looked up one by one."""
        if not len(texts):
            return np.empty(0, np.uint32), np.empty(0, np.int64)
        tied = pc.match_substring_regex(texts, RUN)
        plain = pc.if_else(tied, "", texts)
        # a line break goes before every text, so that its first piece is like those of other lines, and is left out at the end
        pieces = pc.split_pattern(pc.binary_join_element_wise("\n", pc.replace_substring(plain, "\n", " \n"), ""), " ")
        starts = pieces.offsets.to_numpy()[:-1] - pieces.offsets[0].as_py()
        words = pieces.flatten().dictionary_encode()
        m = self.memory
        at = m.places(words.dictionary)[words.indices.to_numpy()]
        begin, n = m.begin[at], m.size[at]
        begin[starts] += 1
        n[starts] -= 1
        ids = m.ids[_spans(begin, n)]
        counts = np.add.reduceat(n, starts, dtype=np.int64)
        return (ids, counts) if not pc.any(tied).as_py() else self._with_tied(ids, counts, texts, np.flatnonzero(tied))

    def _with_tied(self, ids: np.ndarray, counts: np.ndarray, texts: pa.Array, who: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Puts in the ids of the texts with runs of white space, which PART cuts."""
        parts = {i: PART.findall(texts[i].as_py()) for i in who.tolist()}
        every = {w for x in parts.values() for w in x}
        fresh = [w for w in every if w not in self.parts]
        if len(self.parts) + len(fresh) > REMEMBERED // 8:
            self.parts.clear()
            fresh = list(every)
        for w, e in zip(fresh, self.lib.encode_batch_fast(fresh, add_special_tokens=False)):
            self.parts[w] = np.array(e.ids, "<u4").tobytes()
        out = np.split(ids, np.cumsum(counts)[:-1])
        for i, x in parts.items():
            out[i] = np.frombuffer(b"".join([self.parts[w] for w in x]), "<u4")
        return np.concatenate(out), np.array(list(map(len, out)), np.int64)

    def encode_all(self, texts: list[str]) -> list[list[int]]:
        ids, counts = self.encode_column(pa.array(texts, pa.string()))
        return [x.tolist() for x in np.split(ids, np.cumsum(counts)[:-1])] if texts else []

    def decode(self, ids: list[int]) -> str:
        return self.lib.decode(ids, skip_special_tokens=False)


_ENCODERS: dict[str, Encoder] = {}


def encoder(path: str | None = None) -> Encoder:
    path = path or default_tokenizer()
    if path not in _ENCODERS:
        _ENCODERS[path] = Encoder(path)
    return _ENCODERS[path]


def default_tokenizer() -> str:
    from duograph import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")
