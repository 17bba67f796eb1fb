"""Token counts by a finite-state transducer compiled from a byte-level BPE vocabulary.

BPE of a pre-token is the one sequence of tokens in which each neighbouring pair is stable,
that is, encodes to itself. So the last token after a byte follows from the last tokens at
the earlier positions from which a longer token may still grow. A state holds those
positions: the vocabulary-trie node that the bytes since then have reached, the last token
there, and its token count against the count now. There are finitely many. Transitions are
annotated with the change of the token count and are built when first met, as lazily
determinised automata are; the states kept are bounded.

A stream is cut into chunks of equal length. A pre-token start sets the state back, so a
chunk's state map is constant from its first start on: all chunks run from there side by
side. The map of a chunk without a start is worked out where it is needed: all such chunks
run at once from a guessed state, and a scan hands each the exit state of the one before it
until none differs from the state that its map was worked out for. Tokens are short, so a
few turns are enough; the bytes before a chunk's first start run last, from its final entry.
"""

from __future__ import annotations

import numpy as np

from .pretokens import Splitter, symbols_of_bytes

FREE = -1
START = 0
#: Turns of the scan in which all chunks run side by side.
TURNS = 6


class Transducer:
    def __init__(self, path: str, max_states: int = 300_000):
        self.splitter = Splitter(path)
        self.max_states = max_states
        symbols = symbols_of_bytes()
        back = {c: b for b, c in enumerate(symbols)}
        vocab = self.splitter.library.get_vocab(with_added_tokens=False)
        self.child: dict[int, int] = {}
        self.token: dict[int, int] = {}
        self.inner: set[int] = set()
        self.text = {}
        for word, number in vocab.items():
            node = 0
            for c in word:
                key = node << 8 | back[c]
                self.inner.add(node)
                node = self.child.setdefault(key, len(self.child) + 1)
            self.token[node] = number
            self.text[number] = word
        self.model = self.splitter.library.model
        self.stable: dict[tuple[int, int], bool] = {}
        self.clear()

    def clear(self) -> None:
        self.states = [((0, FREE, 0),)]
        self.number = {self.states[0]: START}
        self.resize(1 << 16)

    def resize(self, size: int) -> None:
        old = getattr(self, "keys", None) if len(self.states) > 1 else None
        values = getattr(self, "values", None)
        self.size, self.held = size, 0
        self.keys = np.full(size, -1, dtype=np.int64)
        self.values = np.zeros(size, dtype=np.int64)
        if old is not None:
            full = np.flatnonzero(old >= 0)
            for k, v in zip(old[full].tolist(), values[full].tolist(), strict=True):
                self.put(k, v)

    def slot(self, key):
        return (key * 0x9E3779B97F4A7C15 & 0xFFFFFFFFFFFFFFFF) >> 24 & self.size - 1

    def put(self, key: int, value: int) -> None:
        s = self.slot(key)
        while self.keys[s] >= 0:
            s = s + 1 & self.size - 1
        self.keys[s], self.values[s] = key, value
        self.held += 1

    def pair(self, a: int, b: int) -> bool:
        found = self.stable.get((a, b))
        if found is None:
            got = self.model.tokenize(self.text[a] + self.text[b])
            found = self.stable[a, b] = [t.id for t in got] == [a, b]
        return found

    def build(self, key: int) -> int:
        """The transition at state << 8 | byte: next state << 16 | (change of the count + 2**15)."""
        byte, last, count, grown = key & 255, None, 0, []
        for node, before, lead in self.states[key >> 8]:
            to = self.child.get(node << 8 | byte)
            if to is None:
                continue
            if last is None and (t := self.token.get(to)) is not None and (before == FREE or self.pair(before, t)):
                last, count = t, lead + 1
            if to in self.inner:
                grown.append((to, before, lead))
        state = ((0, last, 0), *((n, b, c - count) for n, b, c in grown))
        found = self.number.get(state)
        if found is None:
            found = self.number[state] = len(self.states)
            self.states.append(state)
        return found << 16 | (count + (1 << 15))

    def step(self, state: np.ndarray, byte: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        key = state << 8 | byte
        slot = (key.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(24)).astype(np.int64) & self.size - 1
        value = self.values[slot]
        off = np.flatnonzero(self.keys[slot] != key)
        missing = []
        while len(off):
            at = self.keys[slot[off]]
            unmet = at < 0
            if unmet.any():
                missing.append(off[unmet])
            off = off[~unmet]
            slot[off] = slot[off] + 1 & self.size - 1
            hit = self.keys[slot[off]] == key[off]
            value[off[hit]] = self.values[slot[off[hit]]]
            off = off[~hit]
        if missing:
            missing = np.concatenate(missing)
            new, where = np.unique(key[missing], return_inverse=True)
            if 2 * (self.held + len(new)) > self.size:
                while 2 * (self.held + len(new)) > self.size // 2:
                    self.size *= 2
                self.resize(self.size)
            made = [self.build(k) for k in new.tolist()]
            for k, v in zip(new.tolist(), made, strict=True):
                self.put(k, v)
            value[missing] = np.array(made)[where]
        return value >> 16, (value & 0xFFFF) - (1 << 15)

    def emissions(self, d: np.ndarray, begin: np.ndarray, chunk: int) -> np.ndarray:
        """Change of the token count at each byte of the stream."""
        if len(self.states) > self.max_states:
            self.clear()
        n = len(d)
        lanes = -(-n // chunk)
        byte = np.zeros(lanes * chunk, dtype=np.int64)
        byte[:n] = d
        flag = np.zeros(lanes * chunk, dtype=bool)
        flag[begin] = True
        byte, flag = byte.reshape(lanes, chunk).T.copy(), flag.reshape(lanes, chunk).T.copy()
        known = flag.any(axis=0)
        lead = np.where(known, flag.argmax(axis=0), chunk)
        left = n - chunk * np.arange(lanes)
        emit = np.zeros((chunk, lanes), dtype=np.int32)
        state = np.full(lanes, FREE, dtype=np.int64)
        for t in range(chunk):  # constant part of every map
            state[flag[t]] = START
            on = np.flatnonzero((state >= 0) & (left > t))
            if len(on):
                state[on], emit[t, on] = self.step(state[on], byte[t, on])

        def lead_in(rows: np.ndarray, entry: np.ndarray) -> np.ndarray:
            """Runs the bytes before the first start of each chunk from its entry state; the states reached."""
            now = entry.copy()
            for t in range(int(lead[rows].max())):
                on = np.flatnonzero((t < lead[rows]) & (left[rows] > t))
                if not len(on):
                    break
                now[on], emit[t, rows[on]] = self.step(now[on], byte[t, rows[on]])
            return now

        whole = np.flatnonzero(~known)
        used = np.full(lanes, FREE, dtype=np.int64)
        for turn in range(TURNS):  # scan of the chunks without a start, all side by side: each takes what the one before it gives now
            entry = state[whole - 1] if turn else np.full(len(whole), START)
            todo = entry != used[whole]
            if not todo.any():
                break
            used[whole[todo]] = entry[todo]
            state[whole[todo]] = lead_in(whole[todo], entry[todo])
        while True:  # runs whose states still depend on their far past: each from its first open chunk on
            open_ = whole[used[whole] != state[whole - 1]]
            if not len(open_):
                break
            first = open_[~np.isin(open_ - 1, open_)]
            used[first] = state[first - 1]
            state[first] = lead_in(first, used[first])
        rest = np.flatnonzero(known & (lead > 0))
        if len(rest):
            lead_in(rest, state[rest - 1])
        return emit.T.reshape(-1)[:n]

    def counts(self, data: np.ndarray, offsets: np.ndarray, chunk: int = 256) -> np.ndarray:
        """Tokens of each text, special strings in the text counted as one token each."""
        d, begin, _, special = self.splitter.split(data, offsets)
        emit = self.emissions(d, begin, chunk) if len(d) else np.zeros(0, np.int32)
        for s, e, _ in special:
            emit[s:e] = 0
            emit[s] = 1
        total = np.concatenate(([0], np.cumsum(emit, dtype=np.int64)))
        off = offsets - offsets[0]
        return total[off[1:]] - total[off[:-1]]
