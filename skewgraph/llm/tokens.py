"""Encoding of whole texts with public tokenizer files.

Both vocabularies cut a text into pre-tokens before they merge anything, and a
single blank or line break between two other characters always ends one. So the
ids of a text are those of its pieces between such places, one after the other.
A batch is cut by Arrow and its distinct pieces are listed; the library encodes
those that are not in a bounded table of pieces seen before, and the ids are
put in place by numpy. Texts with other white space, or with runs of it, go to
the library whole. A vocabulary's added tokens have no white space, so a cut
never parts one; in a text they get their own ids, as by the library's default.
"""

from __future__ import annotations

import os
import re
from array import array

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from . import common

#: Pieces whose ids are kept in a worker; about 260 MB at most.
CACHE_PIECES = 1_200_000
#: Bytes of text that are encoded at once: a batch's distinct pieces are looked up once.
ENCODED_BYTES = 8 << 20
#: Pieces that the library gets as one text.
JOINED_PIECES = 100
#: Pieces whose ids are put in place at once.
GATHERED_PIECES = 1 << 17
#: Longer pieces are not kept.
CACHE_CHARS = 64

_CUT = "\x1f"
_ODD_SPACE = re.compile(r"[^\S \n]")


class PieceEncoder:
    def __init__(self, path: str, cache_pieces: int = CACHE_PIECES) -> None:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # Spark runs one task on each core
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.id_bytes = 2 if self.library.get_vocab_size() <= 1 << 16 else 4
        self.kind, self.dtype = ("H" if self.id_bytes == 2 else "I"), f"<u{self.id_bytes}"
        self.keeps_space = len(self.library.encode(" ", add_special_tokens=False).ids) > 0
        self.between = "\n" if self.keeps_space else " \x01 "
        mark = self.library.encode(self.between.strip(" "), add_special_tokens=False).ids
        if len(mark) != 1:
            raise ValueError("the separating mark is not a single id")
        self.mark = mark[0]
        self.cache_pieces = cache_pieces
        self.cache: dict[str, bytes] = {}

    def _whole(self, text: str) -> bytes:
        return array(self.kind, self.library.encode(text, add_special_tokens=False).ids).tobytes()

    def _pieces(self, texts: pa.Array) -> pa.ListArray:
        if self.keeps_space:
            texts = pc.replace_substring(pc.replace_substring(texts, " ", _CUT + " "), "\n", f"{_CUT}\n{_CUT}")
        else:
            texts = pc.replace_substring(pc.replace_substring(texts, " ", _CUT), "\n", _CUT)
        return pc.split_pattern(texts, _CUT)

    def _uneven(self, texts: pa.Array) -> np.ndarray:
        """True where pieces may not end where pre-tokens do."""
        bad = pc.or_(pc.match_substring(texts, _CUT), pc.match_substring(texts, "\x01"))
        if self.keeps_space:
            for run in ("\n\n", "  ", " \n"):
                bad = pc.or_(bad, pc.match_substring(texts, run))
            bad = pc.or_(bad, pc.ends_with(texts, " "))
        return bad.to_numpy(zero_copy_only=False).astype(bool)

    def _ids(self, pieces: list[str]) -> list[bytes]:
        """The ids of distinct pieces."""
        known = list(map(self.cache.get, pieces))
        new = [i for i, ids in enumerate(known) if ids is None]
        if new:
            names = [pieces[i] for i in new]
            fresh = self._fresh(names)
            for i, ids in zip(new, fresh):
                known[i] = ids
            if len(self.cache) + len(new) > self.cache_pieces:
                self.cache, names, fresh = {}, pieces, known  # what this batch has includes the frequent ones
            self.cache.update((p, ids) for p, ids in zip(names, fresh) if len(p) <= CACHE_CHARS)
        return known

    def _fresh(self, names: list[str]) -> list[bytes]:
        """The library's ids of pieces, a hundred in a text with a mark between them, which is one id that no piece has."""
        out: list[bytes] = []
        groups = [names[at : at + JOINED_PIECES] for at in range(0, len(names), JOINED_PIECES)]
        for at in range(0, len(groups), 20):
            found = self.library.encode_batch_fast([self.between.join(g) for g in groups[at : at + 20]], add_special_tokens=False)
            for group, x in zip(groups[at : at + 20], found):
                raw = array(self.kind, x.ids).tobytes()
                ends = np.flatnonzero(np.frombuffer(raw, dtype=self.dtype) == self.mark)
                if len(ends) != len(group) - 1:
                    out += map(self._whole, group)
                    continue
                begin = 0
                for end in [*(ends * self.id_bytes).tolist(), len(raw)]:
                    out.append(raw[begin:end])
                    begin = end + self.id_bytes
        return out

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """The ids of all texts in a row (16 or 32 bits each), and where each text's begin; nulls are empty."""
        texts = pc.fill_null(texts.cast(pa.large_string()), "")
        cut = self._pieces(texts)
        offsets = np.asarray(cut.offsets)
        table = cut.flatten().dictionary_encode()
        codes, names = np.asarray(table.indices), table.dictionary.to_pylist()
        uneven = self._uneven(texts)
        if _ODD_SPACE.search("".join(names)):
            odd = np.array([bool(_ODD_SPACE.search(p)) for p in names])
            hits = np.concatenate(([0], np.cumsum(odd[codes])))
            uneven |= hits[offsets[1:]] > hits[offsets[:-1]]
        known = self._ids(names)
        size = np.fromiter(map(len, known), dtype=np.int64, count=len(known)) // self.id_bytes
        flat = np.frombuffer(b"".join(known), dtype=self.dtype)
        begin = np.cumsum(size) - size
        each = size[codes]
        ends = np.concatenate(([0], np.cumsum(each)))
        ids = np.empty(ends[-1], dtype=self.dtype)
        for lo in range(0, len(codes), GATHERED_PIECES):  # in parts, so that the places stay few
            hi = min(lo + GATHERED_PIECES, len(codes))
            at = np.repeat((begin[codes[lo:hi]] - ends[lo:hi] + ends[lo]).astype(np.int32), each[lo:hi])
            at += np.arange(len(at), dtype=np.int32)
            ids[ends[lo] : ends[hi]] = flat[at]
        bounds = ends[offsets]
        if uneven.any():
            parts = [np.frombuffer(self._whole(texts[i].as_py()), dtype=self.dtype) if u else ids[bounds[i] : bounds[i + 1]] for i, u in enumerate(uneven.tolist())]
            bounds = np.concatenate(([0], np.cumsum([len(p) for p in parts])))
            ids = np.concatenate(parts)
        return ids, bounds


_encoders: dict[tuple[str, int], PieceEncoder] = {}


def encoder(path: str, cache_pieces: int = CACHE_PIECES) -> PieceEncoder:
    """The process's encoder for a file and a bound on kept pieces; others are dropped."""
    if (path, cache_pieces) not in _encoders:
        _encoders.clear()
        _encoders[path, cache_pieces] = PieceEncoder(path, cache_pieces)
        common.keeps("tokens", _encoders.clear)
    return _encoders[path, cache_pieces]


def id_bytes(path: str, cache_pieces: int = CACHE_PIECES) -> int:
    """Bytes of an id: 2, or 4 for vocabularies of over 65,536 ids."""
    common.entering("tokens")
    return encoder(path, cache_pieces).id_bytes


def encode_texts(path: str, texts: pa.Array | list[str | None], cache_pieces: int = CACHE_PIECES) -> list[bytes]:
    """The ids of each text as little-endian unsigned numbers of id_bytes each."""
    if not isinstance(texts, pa.Array):
        texts = pa.array(texts, type=pa.large_string())
    if not len(texts):
        return []
    by = encoder(path, cache_pieces)
    ids, bounds = by.encode(texts)
    raw, at = ids.tobytes(), (bounds * by.id_bytes).tolist()
    return [raw[a:b] for a, b in zip(at, at[1:])]
