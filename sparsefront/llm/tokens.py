"""Token ids of whole texts, by the tokenizers library, each distinct word of a slice of texts merged once.

Both vocabularies split a text into words before any merge, and never merge across a space or a line break that stands between two
characters that aren't white space. The special tokens, which the library finds in a text before it splits it, hold neither. So a text may be cut before each such place, every distinct part encoded once, and the
ids joined: the result equals that of the whole text (tests hold the two against each other). A word of letters and the marks that follow it are split in both vocabularies as well,
so words that differ in the marks alone are merged once.

Arrow cuts a slice of texts and finds its distinct parts. Those of letters go to the library some hundred at a time, as one text with a mark between them that
has an id of its own; the few others go one by one, as do texts with runs of white space. Nothing is remembered from slice to slice.
Ids are little-endian unsigned 16-bit integers while they travel; both vocabularies have fewer than 65,536.
"""

from __future__ import annotations

import os
import re

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from .shingles import parts, raw

SLICE = 12 << 20  # bytes of text that are cut at a time
MANY = 200  # words in a text for the library
GATHER = 1 << 18  # parts whose ids are put together at a time
_CUT = re.compile(r"(?<=\S)(?= (?=\S))")
_WHITE = r"[\t-\r\x1c-\x20\x{85}\p{Z}]"  # the white space of Python's \s, as Arrow's expressions write it
#: Letters of which all editions of Unicode think alike, without the dotted capital I, which becomes two characters in lower case; then ASCII marks.
_WORD = r"^(?P<line>\n?)(?P<stem>[A-Za-z\x{C0}-\x{D6}\x{D8}-\x{F6}\x{F8}-\x{12F}\x{131}-\x{24F}]+)(?P<marks>[!-/:-@\[-`{-~]*)$"


def ragged(flat: np.ndarray, start: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The stretches of a flat array one after another, and where each begins (with the end)."""
    stop = np.zeros(len(length) + 1, np.int64)
    np.cumsum(length, out=stop[1:])
    kind = np.int32 if max(stop[-1], len(flat)) < 1 << 31 else np.int64
    return flat[np.repeat((start - stop[:-1]).astype(kind), length) + np.arange(stop[-1], dtype=kind)], stop


class Encoder:
    """batch(column) gives an array of ids for each row. spaced: a space belongs to the word that follows it."""

    def __init__(self, name: str, path: str | None = None):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer, pre_tokenizers

        if path is None:
            from sparsefront import _tokenizer_assets

            path = _tokenizer_assets.path(name)
        self.tok = Tokenizer.from_file(path)
        self.spaced = not name.startswith("word")
        self.mark = "\n" if self.spaced else "\0"
        self.full = self.tok.pre_tokenizer
        #: For letters alone, which both vocabularies keep in one piece: no need to split them by the full rule.
        self.plain = pre_tokenizers.Sequence([pre_tokenizers.Split(self.mark, "isolated"), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
        (mark,) = self.tok.encode_batch_fast([self.mark], add_special_tokens=False)
        (self.mark_id,) = mark.ids

    def _each(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """The ids of texts one after another, and how many each has."""
        ids = [np.zeros(0, "<u2")]
        for lo in range(0, len(texts), 10_000):
            ids += [np.array(e.ids, "<u2") for e in self.tok.encode_batch_fast(texts[lo : lo + 10_000], add_special_tokens=False)]
        return np.concatenate(ids), np.array([len(x) for x in ids[1:]], np.int64)

    def _words(self, words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """The same for words of letters, spaces before them included."""
        if not len(words):
            return np.zeros(0, "<u2"), np.zeros(0, np.int64)
        edge = np.unique(np.r_[np.arange(0, len(words), MANY), len(words)]).astype(np.int32)
        texts = pc.binary_join(pa.ListArray.from_arrays(pa.array(edge), words), self.mark)
        end, got = np.array([self.mark_id], "<u2"), []
        self.tok.pre_tokenizer = self.plain
        for lo in range(0, len(texts), 50):  # the library's own results take some 100 bytes for each id
            for e in self.tok.encode_batch_fast(texts[lo : lo + 50].to_pylist(), add_special_tokens=False):
                got += [np.array(e.ids, "<u2"), end]
        self.tok.pre_tokenizer = self.full
        ids = np.concatenate(got)
        is_end = ids == self.mark_id
        length = np.diff(np.flatnonzero(is_end), prepend=-1) - 1
        if len(length) != len(words):
            raise ValueError("the mark's id is not the mark's alone")
        return ids[~is_end], length

    def ids(self, text: str | None) -> np.ndarray:
        pieces = (text or "").replace("\n", " ").split(" ") if not self.spaced else _CUT.split(text or "")
        each = list(dict.fromkeys(pieces))
        flat, length = self._each(each)
        place = {p: i for i, p in enumerate(each)}
        at = np.array([place[p] for p in pieces], np.int64)
        return ragged(flat, (np.cumsum(length) - length)[at], length[at])[0]

    def batch(self, column: pa.Array, end_id: int, at_once: int = SLICE) -> list[np.ndarray]:
        """The ids of every row, with end_id after them; null is empty. More bytes ``at_once`` take more memory and less time."""
        column = pc.fill_null(column, "")
        out: list[np.ndarray] = []
        for lo, hi in parts(raw(column)[1], at_once):
            out += self._slice(column.slice(lo, hi - lo).cast(pa.string()), end_id)
        return out

    def _slice(self, column: pa.Array, end_id: int) -> list[np.ndarray]:
        tail = np.array([end_id], "<u2")
        if self.spaced:  # a part that begins with a line break has no space before it; nor has a text's first part, which is given a line break
            odd = pc.match_substring_regex(column, rf"[ \n]{_WHITE}|{_WHITE}[ \n]").to_numpy(zero_copy_only=False)
            plain = pc.if_else(pa.array(odd), pa.scalar("", column.type), column) if odd.any() else column
            plain = pc.binary_join_element_wise(pa.scalar("\n"), pc.replace_substring(plain, "\n", " \n"), "")
        else:
            odd, plain = np.zeros(len(column), bool), pc.replace_substring(column, "\n", " ")
        words = pc.split_pattern(plain, " ")
        edge = words.offsets.to_numpy()
        edge = edge - edge[0]
        coded = words.flatten().dictionary_encode()
        flat, start, length = self._distinct(coded.dictionary)
        place, skip = coded.indices.to_numpy(zero_copy_only=False), int(self.spaced)
        del words, plain, coded
        got = []
        for lo, hi in parts(edge, GATHER):
            here = place[edge[lo] : edge[hi]]
            ids, stop = ragged(flat, start[here], length[here])
            ends = stop[edge[lo : hi + 1] - edge[lo]].tolist()
            got += [np.append(ids[a + skip : b], tail) for a, b in zip(ends[:-1], ends[1:], strict=True)]
        for i in np.flatnonzero(odd).tolist():
            got[i] = np.append(self.ids(column[i].as_py()), tail)
        return got

    def _distinct(self, each: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Ids of distinct parts, in a flat array: where each part's begin, and how many they are."""
        read = pc.extract_regex(each, _WORD)
        known = read.is_valid().to_numpy(zero_copy_only=False)
        read = read.filter(pa.array(known))
        line, stem, marks = (read.field(k) for k in range(3))
        line = pc.equal(line, "\n")
        if self.spaced:
            stem = pc.binary_join_element_wise(pc.if_else(line, "", " "), stem, "")
        stem, marks = stem.dictionary_encode(), marks.dictionary_encode()
        others = each.filter(pa.array(~known)).to_pylist()
        lined = np.array([p.startswith("\n") for p in others], bool)
        pool = [(np.array([self.mark_id], "<u2"), np.ones(1, np.int64)), self._words(stem.dictionary), self._each(marks.dictionary.to_pylist())]
        pool.append(self._each([(p[1:] if p[:1] == "\n" else " " + p) if self.spaced else p for p in others]))
        base = np.cumsum([0, *(len(x) for x, _ in pool)])
        # of each part: the line break, the word, the marks (others: the line break and the rest)
        start, length = np.zeros((len(each), 3), np.int64), np.zeros((len(each), 3), np.int64)
        if self.spaced:
            length[known, 0] = line.to_numpy(zero_copy_only=False)
            length[~known, 0] = lined
        for k, place in ((1, stem.indices), (2, marks.indices)):
            size, place = pool[k][1], place.to_numpy(zero_copy_only=False)
            start[known, k], length[known, k] = (base[k] + np.cumsum(size) - size)[place], size[place]
        size = pool[3][1]
        start[~known, 1], length[~known, 1] = base[3] + np.cumsum(size) - size, size
        flat, stop = ragged(np.concatenate([x for x, _ in pool]), start.ravel(), length.ravel())
        return flat, stop[:-1:3], length.sum(axis=1)


_made: dict[tuple[str, str | None], Encoder] = {}


def encoder(name: str, path: str | None = None) -> Encoder:
    """One for each worker process."""
    if (name, path) not in _made:
        _made[name, path] = Encoder(name, path)
    return _made[name, path]


def sentence_ends(name: str, path: str | None = None) -> np.ndarray:
    """For each id: does its text end with a full stop, an exclamation or question mark, or hold a line break?"""
    tok = encoder(name, path).tok
    out = np.zeros(1 << 16, bool)
    for token, i in tok.get_vocab().items():
        text = token.removesuffix("</w>")
        out[i] = text.endswith((".", "!", "?", "。")) or "Ċ" in text
    return out
