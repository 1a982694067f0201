"""Encoding of whole texts with a public byte-level vocabulary of the tokenizers library.

The library cuts a text at word borders, spells every piece in the byte
alphabet and merges the pieces one by one, so a piece seen before need not be
merged again. ``Encoder`` cuts at a subset of those borders (before every run of
non-space characters), remembers the ids of what it has seen up to a bounded
number of pieces, and has the library's model merge the rest. Columns of texts
are cut and their distinct pieces found by Arrow, and ids are laid out by numpy,
so Python looks at each distinct piece of a batch once; pieces that come again
are remembered. A text in which a
special token of the vocabulary is spelled out, or a vocabulary with another
way of cutting, is left to the library whole. Tests compare with the library.
"""

from __future__ import annotations

import functools
import json
import os
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex

VOCABULARY = "byte_bpe_50k.json"

# The public cutting rule of byte-level vocabularies of this kind (fixed value).
_PIECE = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+")

#: Space that is not one blank, or one or two line feeds, between two words; and the marks that ``_pieces`` adds itself (Arrow's syntax).
_UNEVEN = (
    r"^ | $|  | \n|\n |\n\n\n|\n\n$|[\x00\x02-\x04\t\x0b-\x0d\x1c-\x1f\x{85}\x{a0}\x{1680}\x{2000}-\x{200a}\x{2028}\x{2029}\x{202f}\x{205f}\x{3000}]"
)
#: One mark between a letter and a blank is a piece of its own (Arrow's syntax).
_MARKED = r"(\pL)([.,;:!?|]) "
#: Pieces whose ids are laid out at once (about a megabyte for each array of places).
_PLACES = 131_072


def vocabulary_path(name: str = VOCABULARY) -> str:
    from hopfold import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _byte_letters() -> list[str]:
    """The letter that stands for each byte: printable Latin-1 for itself, the others from 256 on."""
    own = {*range(33, 127), *range(161, 173), *range(174, 256)}
    spare = iter(range(256, 512))
    return [chr(b) if b in own else chr(next(spare)) for b in range(256)]


class _Spelling(dict):
    """Code point to the letters of its bytes, for str.translate."""

    def __init__(self):
        super().__init__()
        self.letters = _byte_letters()

    def __missing__(self, point: int) -> str:
        value = self[point] = "".join([self.letters[b] for b in chr(point).encode()])
        return value


class _Remembered(dict):
    """Ids as bytes in two generations of at most ``most`` entries; what is asked for again moves to the new one."""

    def __init__(self, make, most: int):
        super().__init__()
        self.make, self.most, self.old = make, most, {}
        self.once: set[str] = set()

    def _kept(self, key: str, value: bytes) -> bytes:
        if len(self) >= self.most:
            self.old = dict(self)
            self.clear()
        self[key] = value
        return value

    def __missing__(self, key: str) -> bytes:
        value = self.old.get(key)
        return self._kept(key, self.make(key) if value is None else value)

    def all(self, keys: list[str], again: list[bool]) -> list[bytes]:
        """The values of many keys; those that are new are kept if ``again`` says so, or if they were new not long ago."""
        out, get, make = [], self.get, self.make
        if len(self.once) > self.most:
            self.once = set()
        for key, often in zip(keys, again, strict=True):
            value = get(key)
            if value is None:
                value = self.old.get(key)
                if value is not None:
                    self._kept(key, value)
                else:
                    value = make(key)
                    if often or key in self.once:
                        self._kept(key, value)
                    else:
                        self.once.add(key)
            out.append(value)
        return out


class Encoder:
    def __init__(self, path: str | None = None, remembered: int = 150_000):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.lib = Tokenizer.from_file(path or vocabulary_path())
        spec = json.loads(self.lib.to_str())
        pre = spec.get("pre_tokenizer") or {}
        plain = not spec.get("normalizer") and not pre.get("add_prefix_space") and not spec["model"].get("ignore_merges")
        self.by_piece = plain and pre.get("type") == "ByteLevel" and pre.get("use_regex", True) and spec["model"]["type"] == "BPE"
        special = [t.content for t in self.lib.get_added_tokens_decoder().values()]
        self.special = regex.compile("|".join(map(regex.escape, special))) if special else None
        first = {s[0] for s in special}
        self.first = first.pop() if len(first) == 1 else None
        self.tokenize = self.lib.model.tokenize
        self.spelling = _Spelling()
        self.words = _Remembered(self._word, remembered // 4)
        self.spaced = _Remembered(self._piece, remembered)
        self.line_end = self._word("\n") if self.by_piece else b""

    def _merge(self, piece: str) -> bytes:
        return array("I", [t.id for t in self.tokenize(piece.translate(self.spelling))]).tobytes()

    def _word(self, word: str) -> bytes:
        return b"".join(map(self._merge, _PIECE.findall(word)))

    def _piece(self, piece: str) -> bytes:
        """The ids of a piece: a word at the start of the text (after a mark) or of a line, a mark at a word, or a word after a blank."""
        first = piece[0]
        if first == "\n":
            return self.line_end + self.words[piece[1:]]
        if first in "\x00\x04":
            return self.words[piece[1:]]
        if piece.isalpha():
            return array("I", [t.id for t in self.tokenize("\u0120" + (piece if piece.isascii() else piece.translate(self.spelling)))]).tobytes()
        return self._word(" " + piece)

    def packed(self, text: str | None) -> bytes:
        """The ids of a text as unsigned 32-bit numbers of this machine's byte order."""
        if not text:
            return b""
        if not self.by_piece or (self.special and (self.first is None or self.first in text) and self.special.search(text)):
            return array("I", self.lib.encode(text, add_special_tokens=False).ids).tobytes()
        return b"".join(map(self.words.__getitem__, _PIECE.findall(text)))

    def _pieces(self, texts: pa.Array) -> tuple[pa.Array, dict[str, bytes]]:
        """Each text as pieces with a blank between them and a mark at its end; and the ids of texts that are a piece as a whole."""
        texts = pc.fill_null(texts, "")
        if self.by_piece:
            whole = pc.match_substring_regex(texts, _UNEVEN).to_numpy(zero_copy_only=False)
        else:
            whole = np.ones(len(texts), bool)
        if self.by_piece and self.special:
            maybe = pc.match_substring(texts, self.first).to_numpy(zero_copy_only=False) if self.first else np.ones(len(texts), bool)
            for k in np.flatnonzero(maybe & ~whole):
                whole[k] = self.special.search(texts[k].as_py()) is not None
        rows = np.flatnonzero(whole)
        known = {f"\x03{k}": self.packed(texts[k].as_py()) for k in rows.tolist()}
        cut = pc.binary_join_element_wise("\x00", pc.replace_substring(texts, "\n", " \n"), " \x02", "")
        cut = pc.replace_substring_regex(cut, _MARKED, "\\1 \x04\\2 ")
        if len(rows):
            cut = pc.replace_with_mask(cut, pa.array(whole), pa.array([f"\x03{k} \x02" for k in rows.tolist()], cut.type))
        return cut, known

    def _coded(self, texts: pa.Array, end: bytes) -> tuple[list[bytes], np.ndarray, np.ndarray, np.ndarray]:
        """(ids of the distinct pieces, number of ids of each, the pieces of all texts by index, index of each text's last piece)."""
        cut, known = self._pieces(texts)
        known["\x02"] = end
        lists = pc.split_pattern(cut, " ")
        del cut
        last = lists.offsets.to_numpy()[1:] - lists.offsets[0].as_py() - 1
        flat = lists.flatten()
        del lists
        coded = flat.dictionary_encode()
        del flat
        at, names = coded.indices.to_numpy(), coded.dictionary.to_pylist()
        own = {k: known[names[k]] for k in np.flatnonzero(pc.match_substring_regex(coded.dictionary, "^[\x02\x03]")).tolist()}
        for k in own:
            names[k] = "\x00"
        held = self.spaced.all(names, (np.bincount(at) > 1).tolist())
        for k, ids in own.items():
            held[k] = ids
        sizes = np.fromiter(map(len, held), np.int64, len(held)) // 4
        return held, sizes, at, last

    def counts(self, texts: pa.Array) -> np.ndarray:
        """The number of ids of every text of a column."""
        if not len(texts):
            return np.empty(0, np.int64)
        _, sizes, at, last = self._coded(texts, b"")
        return np.diff(np.cumsum(sizes[at])[last], prepend=0)

    def column(self, texts: pa.Array, end: int) -> tuple[np.ndarray, np.ndarray]:
        """The ids of all texts of a column, ``end`` after each, and the number of each text's."""
        if not len(texts):
            return np.empty(0, np.uint32), np.empty(0, np.int64)
        ids, counts = zip(*self.columns(texts, end), strict=True)
        return np.concatenate(ids), np.concatenate(counts)

    def columns(self, texts: pa.Array, end: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """What ``column`` gives, for one run of whole texts after the other, so that places of all their ids are never held at once."""
        if not len(texts):
            return
        held, sizes, at, last = self._coded(texts, array("I", [end]).tobytes())
        packed, begin = np.frombuffer(b"".join(held), np.uint32), np.cumsum(sizes) - sizes
        del held
        done = first = 0  # text and piece
        while done < len(last):
            stop = max(done + 1, int(np.searchsorted(last, first + _PLACES)))
            here = at[first : int(last[stop - 1]) + 1]
            n = sizes[here]
            upto = np.cumsum(n)
            shift = begin[here] - (upto - n)  # from a place in the result to one among the distinct pieces
            yield packed[np.repeat(shift, n) + np.arange(upto[-1])], np.diff(upto[last[done:stop] - first], prepend=0)
            done, first = stop, int(last[stop - 1]) + 1

    def encode(self, text: str | None) -> list[int]:
        return np.frombuffer(self.packed(text), np.uint32).tolist()


@functools.lru_cache(maxsize=2)
def encoder(path: str | None = None) -> Encoder:
    """One encoder for each vocabulary and Python process: workers keep what they remember between tasks."""
    return Encoder(path)
