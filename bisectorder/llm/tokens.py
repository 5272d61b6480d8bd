"""Token ids of whole texts by the tokenizers library, each distinct part encoded once.

Both vocabularies cut a text into parts before merging: runs of letters, digits or other
marks, with or without a space before them.  Where a part begins follows from the classes of
neighbouring bytes, so parts are found for a whole batch at once; Arrow's hash table numbers
them, and only distinct parts that are new to the worker meet the library's model.

That holds for ASCII and for the Latin letters of two bytes.  Where anything else occurs (other
scripts, control characters, a special token's string) the stretch from the space before it to
the space after it is given to the library whole, and remembered likewise; a space after
a character that is not white space always begins a new part, so such cuts change no id.
"""

from __future__ import annotations

import os
from itertools import chain, repeat

import numpy as np
import pyarrow as pa

#: Parts remembered by a worker; the memory is dropped and begun anew beyond it.
CACHE_PIECES = 700_000
BLANK, LETTER, DIGIT, MARK, ODD = range(5)
SPACE, QUOTE = 32, 39
#: Endings that the vocabularies' patterns join with the apostrophe before them.
ENDINGS = ("s", "t", "re", "ve", "m", "ll", "d")
#: First bytes of the two-byte letters U+00C0 to U+027F, and the second bytes of the two signs among them, after C3.
LEADS, SIGNS = (0xC3, 0xC9), (0x97, 0xB7)


def _classes() -> np.ndarray:
    out = np.full(256, ODD, np.uint8)
    out[33:127] = MARK
    out[48:58] = DIGIT
    out[65:91] = out[97:123] = LETTER
    out[[9, 10, 13, SPACE]] = BLANK
    out[LEADS[0] : LEADS[1] + 1] = LETTER
    return out


_CLASS = _classes()
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def _byte_names() -> list[str]:
    """Printable stand-ins of the 256 bytes: a byte's own Latin-1 character if it is printable, else the next free one from 256 on."""
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    free = iter(range(256, 512))
    return [chr(b) if b in own else chr(next(free)) for b in range(256)]


_NAMES = dict(enumerate(_byte_names()))
_GAP = _NAMES[SPACE]


def vocabulary_path(name: str) -> str:
    from bisectorder import _tokenizer_assets

    return _tokenizer_assets.path(name)


def byte_classes(data: np.ndarray) -> np.ndarray:
    """Class of every byte of UTF-8 text; the second byte of a letter is a letter."""
    out = _CLASS[data]
    wide = np.nonzero(data >= 0x80)[0]
    if len(wide):
        byte, before = data[wide], data[np.maximum(wide - 1, 0)]
        second = (byte < 0xC0) & (before >= LEADS[0]) & (before <= LEADS[1])
        sign = second & (before == LEADS[0]) & np.isin(byte, SIGNS)
        out[wide[second & ~sign]] = LETTER
        out[wide[sign] - 1] = ODD
    return out


def _endings(data: np.ndarray, kind: np.ndarray, begins: np.ndarray, last: np.ndarray) -> None:
    """Move the borders of parts around an apostrophe and its ending; ``last`` marks texts' last bytes."""
    at = np.nonzero(data == QUOTE)[0]
    at = at[begins[at] & ~last[at]]
    at = at[kind[at + 1] == LETTER]
    if not len(at):
        return
    text = np.concatenate([data, np.zeros(2, np.uint8)])
    ended = np.concatenate([last, np.ones(2, bool)])
    taken = np.zeros(len(at), np.int64)
    for ending in ENDINGS:
        fits = text[at + 1] == ord(ending[0])
        if len(ending) == 2:
            fits &= ~ended[at + 1] & (text[at + 2] == ord(ending[1]))
        taken[fits] = len(ending)
    at, taken = at[taken > 0], taken[taken > 0]
    begins[at + 1] = False
    after = at + 1 + taken
    inside = ~last[at + taken]
    begins[after[inside]] = True


class PieceTokenizer:
    """``encode(texts)`` gives (all ids joined, ids per text).

    ``spaces_matter``: a space belongs to the part after it; otherwise white space is dropped, letters
    are lowered and every digit is a part.  With ``special_text`` the strings of special tokens count
    as ordinary text; without it they give the special ids, as the library does by itself.
    """

    def __init__(self, name: str, spaces_matter: bool, special_text: bool = False):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.lib = Tokenizer.from_file(vocabulary_path(name))
        self.lib.encode_special_tokens = special_text
        self.model = self.lib.model
        self.spaces_matter = spaces_matter
        self._forget()

    def _forget(self) -> None:
        self.slot: dict[bytes, int] = {}
        self.pool = np.empty(1 << 20, np.uint32)
        self.used = 0
        self.start, self.size = np.zeros(1 << 16, np.int32), np.zeros(1 << 16, np.int32)
        self.n = 0

    def _part(self, part: bytes) -> list[int]:
        """Ids of one part whose borders are known."""
        if part.isascii():
            text = part.decode()
            if text[0] == " " and len(text) > 1 and text[1] > " ":
                text = _GAP + text[1:]
            elif text[0] <= " ":
                text = text.translate(_NAMES)
        elif self.spaces_matter:
            text = part.decode("latin-1").translate(_NAMES)
        else:
            low = part.decode().lower()
            if not low.isalpha():
                return self.lib.encode(part.decode(), add_special_tokens=False).ids
            text = low.encode().decode("latin-1").translate(_NAMES)
        return [t.id for t in self.model.tokenize(text)]

    def _learn(self, pieces: list[bytes], odd: np.ndarray) -> None:
        found = [None if o else self._part(p) for p, o in zip(pieces, odd.tolist(), strict=True)]
        strange = np.nonzero(odd)[0].tolist()
        for i, e in zip(strange, self.lib.encode_batch_fast([pieces[i].decode() for i in strange], add_special_tokens=False), strict=True):
            found[i] = e.ids
        counts = np.fromiter(map(len, found), np.int64, len(found))
        ids = np.fromiter(chain.from_iterable(found), np.uint32, int(counts.sum()))
        while self.used + len(ids) > len(self.pool):
            self.pool = np.concatenate([self.pool, np.empty_like(self.pool)])
        while self.n + len(pieces) > len(self.start):
            self.start, self.size = np.concatenate([self.start, self.start]), np.concatenate([self.size, self.size])
        self.pool[self.used : self.used + len(ids)] = ids
        self.start[self.n : self.n + len(pieces)] = self.used + np.cumsum(counts) - counts
        self.size[self.n : self.n + len(pieces)] = counts
        self.slot.update(zip(pieces, range(self.n, self.n + len(pieces)), strict=True))
        self.n += len(pieces)
        self.used += len(ids)

    def _slots(self, pieces: list[bytes], odd: np.ndarray) -> np.ndarray:
        """Slots of distinct parts."""
        out = np.fromiter(map(self.slot.get, pieces, repeat(-1)), np.int32, len(pieces))
        new = np.nonzero(out < 0)[0]
        if len(new):
            at = self.n
            self._learn([pieces[i] for i in new.tolist()], odd[new])
            out[new] = np.arange(at, self.n)
        return out

    def _parts(self, data: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(bytes kept, of those: where parts begin and whether they are odd, number of bytes kept before each).

        ``first`` holds the offsets of non-empty texts.
        """
        n = len(data)
        kind = byte_classes(data)
        begins = np.empty(n, bool)
        begins[0] = True
        np.not_equal(kind[1:], kind[:-1], out=begins[1:])
        begins[first] = True
        last = np.zeros(n, bool)
        last[first[1:] - 1] = True
        last[n - 1] = True
        blank = kind == BLANK
        if self.spaces_matter:
            before = np.nonzero(blank & ~last)[0]
            before = before[~blank[before + 1]]  # white space before something else stands apart from what precedes it
            begins[before] = True
            begins[before[data[before] == SPACE] + 1] = False
        else:
            begins |= kind == DIGIT
            data = _LOWER[data]
        _endings(data, kind, begins, last)
        strange = kind == ODD
        special = np.nonzero(data[:-1] == ord("<"))[0]
        strange[special[data[special + 1] == ord("|")]] = True
        odd = np.zeros(n, bool)
        where = np.nonzero(strange)[0]
        if len(where):
            spaces = np.nonzero(data == SPACE)[0]
            spaces = spaces[(spaces > 0) & ~np.isin(kind[spaces - 1], (BLANK, ODD))]
            cuts = np.union1d(spaces, first)
            unit = np.unique(np.searchsorted(cuts, where, side="right") - 1)
            begin, end = cuts[unit], np.append(cuts, n)[unit + 1]
            edge = np.zeros(n + 1, np.int8)
            edge[begin] += 1
            edge[end] -= 1
            odd = np.cumsum(edge[:-1], dtype=np.int8) > 0
            begins[odd] = False
            begins[begin] = True
            begins[end[end < n]] = True
        if self.spaces_matter:
            return data, begins, odd, None
        keep = ~blank | odd
        held = np.concatenate([[0], np.cumsum(keep)])
        return data[keep], begins[keep], odd[keep], held

    def encode(self, texts: list[str] | pa.Array) -> tuple[np.ndarray, np.ndarray]:
        if self.n > CACHE_PIECES:
            self._forget()
        column = (texts if isinstance(texts, pa.Array) else pa.array(texts, pa.large_string())).cast(pa.large_string())
        edges = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1] if len(column) else np.zeros(1, np.int64)
        edges = edges - edges[0] if len(edges) else edges
        if not len(column) or edges[-1] == 0:
            return np.empty(0, np.uint32), np.zeros(len(column), np.int64)
        lo = int(np.frombuffer(column.buffers()[1], np.int64)[column.offset])
        raw = np.frombuffer(column.buffers()[2], np.uint8)[lo : lo + int(edges[-1])]
        full = edges[:-1][edges[1:] > edges[:-1]]
        data, begins, odd, held = self._parts(raw, full)
        at = np.nonzero(begins)[0]
        offsets = np.append(at, len(data)).astype(np.int32 if len(data) < 2**31 - 1 else np.int64)
        kind = pa.binary() if offsets.dtype == np.int32 else pa.large_binary()
        if not self.spaces_matter:
            raw_text = np.array(raw) if odd.any() else None
            if raw_text is not None:  # what the library sees whole keeps its letters' case
                kept = np.diff(held) > 0
                data = np.where(odd, raw_text[kept], data)
        column_of_parts = pa.Array.from_buffers(kind, len(at), [None, pa.py_buffer(offsets), pa.py_buffer(np.ascontiguousarray(data))])
        coded = column_of_parts.dictionary_encode()
        index = np.asarray(coded.indices)
        words = coded.dictionary.to_pylist()
        odd_word = np.zeros(len(words), bool)
        if odd.any():
            odd_word[index[odd[at]]] = True
        chosen = self._slots(words, odd_word)[index]
        size = self.size[chosen]
        ends = np.cumsum(size, dtype=np.int64)
        n = int(ends[-1]) if len(ends) else 0
        place = np.repeat((self.start[chosen] - (ends - size)).astype(np.int32), size)
        place += np.arange(n, dtype=np.int32)
        ids = self.pool[place]
        borders = held[edges] if held is not None else edges
        total = np.concatenate([[0], ends])
        before = total[np.searchsorted(at, borders)]
        return ids, before[1:] - before[:-1]


def with_end(ids: np.ndarray, sizes: np.ndarray, end: int) -> tuple[np.ndarray, np.ndarray]:
    """The same with the end id after each text."""
    out = np.insert(ids, np.cumsum(sizes), np.uint32(end)) if len(sizes) else ids
    return out.astype(np.uint32, copy=False), sizes + 1


def batches_of(column: pa.Array, size: int = 8_000_000):
    """Slices of a text column with about so many bytes each (one text at least), and their first rows."""
    column = column.cast(pa.large_string())
    if not len(column):
        return
    edges = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    begin = 0
    while begin < len(column):
        stop = max(begin + 1, int(np.searchsorted(edges, edges[begin] + size, side="right")) - 1)
        yield begin, column.slice(begin, stop - begin)
        begin = stop
