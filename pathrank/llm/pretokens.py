"""Byte-level BPE tokenizer files: pre-token boundaries of many texts at once.

The split pattern of byte-level BPE (contractions; letters, digits or other signs with one
blank before them; white space, whose last character goes with what follows) is local: a
boundary depends on the classes of the characters beside it and on the two after an
apostrophe. So boundaries come from vector comparisons. The class of a character is asked
of the library once and kept, so its Unicode tables are the ones that count.
"""

from __future__ import annotations

import json
import os
import re

import numpy as np

LETTER, DIGIT, OTHER, SPACE, NONE = 0, 1, 2, 3, 9
# fixed values of the pattern: endings of English contractions after an apostrophe
SHORT_ENDINGS = "stmd"
LONG_ENDINGS = ("re", "ve", "ll")


class Splitter:
    """Splits texts as the tokenizer file does; only plain byte-level BPE files are taken."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            held = json.load(f)
        pre = held.get("pre_tokenizer") or {}
        if held.get("normalizer") or held["model"]["type"] != "BPE" or pre.get("type") != "ByteLevel" or pre.get("add_prefix_space") or not pre.get("use_regex", True):
            raise ValueError(f"{path} is no plain byte-level BPE tokenizer")
        if any(x["lstrip"] or x["rstrip"] or x["single_word"] for x in held["added_tokens"]):
            raise ValueError(f"{path} has added tokens that take in their surroundings")
        self.special = {x["content"].encode(): x["id"] for x in held["added_tokens"]}
        self.special_pattern = re.compile(b"|".join(map(re.escape, sorted(self.special, key=len, reverse=True))) or b"(?!)")
        self.table = np.full(0x110000, 255, dtype=np.uint8)

    def _class_of(self, char: str) -> int:
        for other, kind in (("a", LETTER), ("1", DIGIT), ("!", OTHER)):
            if len(self.library.pre_tokenizer.pre_tokenize_str(other + char)) == 1:
                return kind
        return SPACE

    def classes(self, cp: np.ndarray) -> np.ndarray:
        found = self.table[cp]
        new = np.unique(cp[found == 255])
        if len(new):
            for c in new:
                self.table[c] = self._class_of(chr(c))
            found = self.table[cp]
        return found

    def specials(self, raw: bytes, off: np.ndarray) -> list[tuple[int, int, int]]:
        """(start, end, id) of special strings that lie within one text."""
        out = []
        for m in self.special_pattern.finditer(raw):
            text = int(np.searchsorted(off, m.start(), side="right")) - 1
            if m.end() <= off[text + 1]:
                out.append((m.start(), m.end(), self.special[m.group()]))
        return out

    def split(self, data: np.ndarray, offsets: np.ndarray):
        """(bytes, start of each pre-token, index of the first one of each text, specials). Pre-tokens tile the bytes."""
        d = data[offsets[0] : offsets[-1]]
        off = offsets - offsets[0]
        raw = d.tobytes()
        special = self.specials(raw, off) if self.special else []
        cp = np.frombuffer(raw.decode("utf-8").encode("utf-32-le"), dtype=np.uint32)
        pos = np.flatnonzero((d & 0xC0) != 0x80)
        n = len(cp)
        if not n:
            return d, np.zeros(0, np.int64), np.zeros(len(off), np.int64), []
        kind = self.classes(cp)
        edges = off[:-1] if not special else np.unique(np.concatenate((off[:-1], [s for s, _, _ in special], [e for _, e, _ in special])))
        fresh = np.zeros(n + 3, dtype=bool)
        fresh[np.searchsorted(pos, edges[edges < len(d)])] = True
        fresh[n:] = True
        before = np.empty(n, np.uint8)
        before[0], before[1:] = NONE, kind[:-1]
        before[fresh[:n]] = NONE
        after = np.empty(n, np.uint8)
        after[-1], after[:-1] = NONE, kind[1:]
        after[fresh[1 : n + 1]] = NONE
        blank = np.zeros(n, dtype=bool)
        blank[1:] = cp[:-1] == 32
        blank &= before != NONE
        space = kind == SPACE
        start = np.where(space, (before != SPACE) | ((after != SPACE) & (after != NONE)), (before != kind) & ~blank)
        at = np.flatnonzero(start & (cp == 39))
        if len(at):
            far = np.concatenate((cp, np.zeros(3, np.uint32)))
            one = ~fresh[at + 1] & np.isin(far[at + 1], [ord(c) for c in SHORT_ENDINGS])
            two = np.zeros(len(at), dtype=bool)
            for a, b in LONG_ENDINGS:
                two |= (far[at + 1] == ord(a)) & (far[at + 2] == ord(b))
            two &= ~fresh[at + 1] & ~fresh[at + 2]
            wide = np.concatenate((start, np.zeros(3, dtype=bool)))
            wide[at[one | two] + 1] = False
            wide[at[one] + 2] = True
            wide[at[two] + 3] = True
            start = wide[:n]
        for s, e, _ in special:
            i, j = np.searchsorted(pos, (s, e))
            start[i:j] = False
            start[i] = True
        begin = pos[start]
        return d, begin, np.searchsorted(begin, off), special


def symbols_of_bytes() -> list[str]:
    """The printable character that stands for each byte in byte-level BPE vocabularies."""
    plain = [b for lo, hi in ((33, 126), (161, 172), (174, 255)) for b in range(lo, hi + 1)]
    out = {b: chr(b) for b in plain}
    for b in range(256):
        if b not in out:
            out[b] = chr(256 + len(out) - len(plain))
    return [out[b] for b in range(256)]
