"""The splitter of byte-level BPE as a deterministic finite-state transducer.

The pattern 's|'t|'re|'ve|'m|'ll|'d| ?letters| ?digits| ?others|white space, in which a run of white space leaves its last
character to what follows, needs twelve states over eleven classes of characters. Each transition is annotated with the
pieces that it opens, at its own character or at the one before.

Texts are laid end to end, with a mark between them, and cut into chunks of equal length. All chunks run at once from
every state, which gives each chunk a map of states; an inclusive prefix scan composes the maps in log n steps and so
gives the state in which each chunk really begins; one more run from these states reads off the pieces. Nothing depends
on where chunks or batches are cut.
"""

from __future__ import annotations

import json
import re
from functools import lru_cache

import numpy as np
import regex

CHUNK = 256
MARK = "\x00"
#: Classes.
LETTER, DIGIT, OTHER, QUOTE, SPACE, WHITE, END, STMD, RV, ELL, EE = range(11)
#: States: nothing open; in letters, digits, others; after one space or other white; after more of it that ends in a
#: space or other white; after a quote that opened a piece; after such a quote and r or v, or l; after a contraction.
NONE, IN_L, IN_D, IN_O, ONE_S, ONE_W, MORE_S, MORE_W, AT_Q, AT_RV, AT_ELL, DONE = range(12)
HERE, BACK = 1, 2


@lru_cache(maxsize=1)
def classes() -> np.ndarray:
    """The class of each code point."""
    out = np.full(0x110000, OTHER, np.uint8)
    every = "".join(map(chr, [*range(0xD800), *range(0xE000, 0x110000)]))
    for pattern, kind in ((r"\p{L}+", LETTER), (r"\p{N}+", DIGIT), (r"\s+", WHITE)):
        for m in regex.finditer(pattern, every):
            out[ord(m[0][0]) : ord(m[0][-1]) + 1] = kind
    for letters, kind in (("stmd", STMD), ("rv", RV), ("l", ELL), ("e", EE), ("'", QUOTE), (" ", SPACE)):
        out[[ord(c) for c in letters]] = kind
    return out


@lru_cache(maxsize=1)
def transitions() -> tuple[np.ndarray, np.ndarray]:
    """Next state and opened pieces, by state * 11 + class."""
    to, opens = np.zeros((12, 11), np.uint8), np.zeros((12, 11), np.uint8)
    runs = {LETTER: IN_L, DIGIT: IN_D, OTHER: IN_O}
    for s in range(12):
        for c in range(11):
            kind = LETTER if c in (STMD, RV, ELL, EE) else c
            at = IN_L if s in (AT_RV, AT_ELL) else s
            first = BACK if s in (AT_RV, AT_ELL) else 0  # the letter after the quote was no contraction
            if s == AT_Q and c in (STMD, RV, ELL):
                to[s, c] = {STMD: DONE, RV: AT_RV, ELL: AT_ELL}[c]
            elif (s, c) in ((AT_RV, EE), (AT_ELL, ELL)):
                to[s, c] = DONE
            elif kind == END:
                to[s, c], opens[s, c] = NONE, first | HERE
            elif kind in (SPACE, WHITE):
                longer = at in (ONE_S, ONE_W, MORE_S, MORE_W)
                to[s, c] = (MORE_S if longer else ONE_S) + (kind == WHITE)
                opens[s, c] = first | (0 if longer else HERE)
            else:
                joined = at in (ONE_S, MORE_S)  # the space before belongs to this piece
                run = runs.get(kind, IN_O)
                going = at == run or at == AT_Q and run == IN_O
                opens[s, c] = first | (BACK if at in (MORE_S, MORE_W) else 0) | (0 if joined or going else HERE)
                to[s, c] = AT_Q if kind == QUOTE and not joined and not going else run
    return to.ravel(), opens.ravel()


def openings(codes: np.ndarray) -> np.ndarray:
    """Whether a piece begins at each position of a sequence of classes, which starts with nothing open."""
    to, opens = transitions()
    n = len(codes)
    chunks = -(-n // CHUNK) or 1
    grid = np.full(chunks * CHUNK, END, np.uint8)
    grid[:n] = codes
    grid = np.ascontiguousarray(grid.reshape(chunks, CHUNK).T).astype(np.intp)
    maps = np.broadcast_to(np.arange(12, dtype=np.uint8)[:, None], (12, chunks))
    for row in grid:
        maps = to[maps * np.intp(11) + row]
    maps, step = maps.T.copy(), 1
    while step < chunks:  # maps[k] becomes the map of chunks 0 to k
        maps[step:] = np.take_along_axis(maps[step:], maps[:-step].astype(np.intp), axis=1)
        step *= 2
    state = np.concatenate([[NONE], maps[:-1, NONE]]).astype(np.intp)
    found = np.empty((CHUNK, chunks), np.uint8)
    for row, out in zip(grid, found):
        at = state * 11 + row
        out[:] = opens[at]
        state = to[at].astype(np.intp)
    found = found.T.ravel()[:n]
    begins = (found & HERE).astype(bool)
    begins[:-1] |= (found[1:] & BACK).astype(bool)
    return begins


class Splitter:
    """Pieces of texts; the strings of the tokenizer's added tokens, where a text has them, are pieces of their own."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            self.added = {t["content"]: t["id"] for t in json.load(f).get("added_tokens", [])}
        self.find = re.compile("|".join(map(re.escape, sorted(self.added, key=len, reverse=True)))) if self.added else None

    def split(self, texts: list[str | None]) -> tuple[list[str], np.ndarray]:
        """All pieces in order, and where the pieces of each text begin (one more entry than texts)."""
        units, special = [], {}
        firsts = np.zeros(len(texts) + 1, np.int64)  # first unit of each text
        for i, t in enumerate(texts):
            t, at = t or "", 0
            for m in self.find.finditer(t) if self.find else ():
                special[len(units) + 1] = m[0]
                units += [t[at : m.start()], ""]
                at = m.end()
            units.append(t[at:])
            firsts[i + 1] = len(units)
        whole = MARK.join(units) + MARK
        lengths = np.fromiter(map(len, units), np.int64, len(units))
        ends = np.cumsum(lengths + 1) - 1
        codes = classes()[np.frombuffer(whole.encode("utf-32-le", "surrogatepass"), np.uint32)]
        codes[ends] = END
        starts = np.flatnonzero(openings(codes))
        is_end = np.zeros(len(codes), bool)
        is_end[ends] = True
        real = ~is_end[starts]
        stops = np.append(starts[1:], len(codes))[real].tolist()
        begins = starts[real]
        pieces = [whole[a:b] for a, b in zip(begins.tolist(), stops)]
        first_at = np.concatenate([[0], ends + 1])  # of each unit
        offsets = np.searchsorted(begins, first_at[firsts])
        if special:  # rare: put the added tokens in
            units_at = np.searchsorted(begins, first_at)
            out, offsets, unit = [], [0], 0
            for i in range(len(texts)):
                for unit in range(firsts[i], firsts[i + 1]):
                    out += [special[unit]] if unit in special else pieces[units_at[unit] : units_at[unit + 1]]
                offsets.append(len(out))
            return out, np.array(offsets, np.int64)
        return pieces, offsets


def slices(texts: list[str | None], most: int = 1 << 21):
    """Ranges of texts of about `most` characters together, so that memory doesn't follow the batch."""
    at, size = 0, 0
    for i, t in enumerate(texts):
        size += len(t or "")
        if size >= most:
            yield at, i + 1
            at, size = i + 1, 0
    if at < len(texts):
        yield at, len(texts)
