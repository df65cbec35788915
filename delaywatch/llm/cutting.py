"""Cutting texts into the words of byte-level BPE tokenizers."""

from __future__ import annotations

import re
from collections.abc import Callable

import numpy as np

# The published pattern of the 50k byte-level vocabulary, and one that matches alike on PLAIN texts.
PUBLISHED = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
ALIKE = r"""'s|'t|'re|'ve|'m|'ll|'d| ?[^\W\d_]+| ?\d+| ?(?:[^\s\w]|_)+|\s+(?!\S)|\s+"""
#: Bytes of plain texts in Latin-1: ASCII without control characters other than white space, and letters.
PLAIN = bytes([*range(9, 14), *range(0x20, 0x7F), *range(0xC0, 0xD7), *range(0xD8, 0xF7), *range(0xF8, 0x100)])


def plain(text: str) -> bool:
    try:
        return not text.encode("latin-1").translate(None, PLAIN)
    except UnicodeEncodeError:
        return False


def cutter(pattern: str) -> Callable[[str], list[str]]:
    """All matches of a pattern in a text; faster, with the same result, for plain texts under the published one."""
    import regex

    full = regex.compile(pattern).findall
    if pattern != PUBLISHED:
        return full
    fast = re.compile(ALIKE).findall
    return lambda text: fast(text) if plain(text) else full(text)


#: Bytes of texts in Latin-1 that may be cut at spaces: printable ASCII, line feeds, letters.
SAFE = bytes([10, *range(0x20, 0x7F), *range(0xC0, 0xD7), *range(0xD8, 0xF7), *range(0xF8, 0x100)])


def safe(text: str) -> bool:
    """Whether the published pattern's words never reach over a space of this text: single spaces between other
    characters than white space, and nothing but SAFE."""
    try:
        raw = text.encode("latin-1")
    except UnicodeEncodeError:
        return False
    return not (raw.translate(None, SAFE) or b"  " in raw or b"\n " in raw or b" \n" in raw or raw[:1] == b" " or raw[-1:] == b" ")


class Encoder:
    """Joins the encodings of texts' words; `many` encodes the new words of a batch, each once, as bytes of ids of `kind`. Under
    the published pattern a word never reaches over a single space, so what stands between such spaces (a run) is looked up
    whole, once a batch, and only new runs are cut. Words and runs are remembered up to a number; results don't depend on it."""

    def __init__(self, pattern: str, many: Callable[[list[str]], list[bytes]], kind: str, words: int, runs: int):
        self.many, self.cut, self.known, self.kind = many, cutter(pattern), pattern == PUBLISHED, np.dtype(kind)
        self.most, self.runs_left = words, runs
        #: By word; and by what comes after a space, without the space.
        self.words: dict[str, bytes] = {}
        self.after: dict[str, bytes] = {}

    def learn(self, new: list[str]) -> dict[str, bytes]:
        found = dict(zip(new, self.many(new))) if new else {}
        if len(self.words) + len(self.after) < self.most:
            for w, ids in found.items():
                if len(w) <= 64:
                    if w[0] == " ":
                        self.after[w[1:]] = ids
                    else:
                        self.words[w] = ids
        return found

    def of_words(self, cut: list[str]) -> list[bytes]:
        after, words = self.after, self.words
        found = self.learn([w for w in set(cut) if (w[1:] not in after if w[0] == " " else w not in words)])
        return [found.get(w) or (after[w[1:]] if w[0] == " " else words[w]) for w in cut]

    def of_texts(self, cut: list[list[str]]) -> list[bytes]:
        ids, at, out = self.of_words([w for words in cut for w in words]), 0, []
        for words in cut:
            out.append(b"".join(ids[at : at + len(words)]))
            at += len(words)
        return out

    def of_runs(self, runs: list[str]) -> list[bytes]:
        """Each with the space before it: there a word begins."""
        get = self.after.get
        out = list(map(get, runs))
        holes = [i for i, ids in enumerate(out) if ids is None]
        if holes:
            cut = self.cut(" " + " ".join([runs[i] for i in holes]))
            ids = self.of_words(cut)
            starts = [i for i, w in enumerate(cut) if w[0] == " "]
            for h, i, j in zip(holes, starts, [*starts[1:], len(ids)]):
                if j == i + 1:
                    out[h] = ids[i]
                else:
                    out[h] = b"".join(ids[i:j])
                    if self.runs_left and len(runs[h]) <= 64:
                        self.after[runs[h]] = out[h]
                        self.runs_left, self.most = self.runs_left - 1, self.most + 1
        return out

    def of_safe(self, texts: list[str]) -> list[bytes]:
        import pyarrow as pa
        import pyarrow.compute as pc

        parts = pc.split_pattern(pa.array(texts, pa.large_string()), " ")
        ends = parts.offsets.to_numpy()
        first, coded = ends[:-1], parts.flatten().dictionary_encode()
        of, runs = coded.indices.to_numpy(zero_copy_only=False).copy(), coded.dictionary.to_numpy(zero_copy_only=False).tolist()
        # Before the first space there is none to begin with.
        heads = [runs[i] for i in of[first].tolist()]
        of[first] = -1
        used = np.flatnonzero(np.bincount(of[of >= 0], minlength=len(runs)))
        values = [*self.of_runs([runs[i] for i in used.tolist()]), *self.of_texts(list(map(self.cut, heads)))]
        place = np.zeros(len(runs), np.int64)
        place[used] = np.arange(len(used))
        of = place[of]
        of[first] = len(used) + np.arange(len(texts))
        lens = np.fromiter(map(len, values), np.int64, len(values)) // self.kind.itemsize
        start, n = np.cumsum(lens) - lens, lens[of]
        end = np.cumsum(n)
        ids = np.frombuffer(b"".join(values), self.kind)[np.repeat(start[of] - end + n, n) + np.arange(n.sum())].tobytes()
        cuts = [0, *(end[ends[1:] - 1] * self.kind.itemsize).tolist()]
        return [ids[i:j] for i, j in zip(cuts, cuts[1:])]

    def encode(self, texts: list[str]) -> list[bytes]:
        easy = [self.known and safe(x) for x in texts]
        by = {True: iter(self.of_safe([x for x, e in zip(texts, easy) if e]) if any(easy) else ()), False: iter(self.of_texts([self.cut(x) for x, e in zip(texts, easy) if not e]))}
        return [next(by[e]) for e in easy]
