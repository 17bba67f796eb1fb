"""Toxicity: noisy-channel restoration of disguised words, then a learned lexicon.

Words with letters and stand-in digits or signs, long repetitions, and runs of words that may be
one word with blanks in it span a lattice of what may have been meant: signs read as letters,
repetitions shortened, separators and blanks dropped or kept. The Viterbi path through it under a
character trigram model is the restored text. A run is tried where an n-gram of the lexicon
lies across its blanks once signs are read as letters, so no run that could matter is missed. Restored words are scored by character n-grams whose
documents are toxic far more often than chance allows (likelihood ratio, corrected for the
number of n-grams tried), chosen one after the other by the places of such words that they add.
"""

from __future__ import annotations

import hashlib
import heapq
import math
import pickle
import re
from collections import Counter, defaultdict
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import kernels as K
from .shared import BROADCAST_ROWS, slices, small_batches, staged, text_bytes, tidied

U64 = np.uint64
#: Letters that a sign may stand for.
STANDS_FOR = {"0": "o", "1": "il", "2": "z", "3": "e", "4": "a", "5": "s", "6": "g", "7": "t", "8": "b", "9": "g", "@": "a", "$": "s", "!": "i", "|": "il", "+": "t", "€": "e", "*": "aeiou", "(": "c"}
SIGN = re.compile(f"[{re.escape(''.join(STANDS_FOR))}]")
LETTER = re.compile(r"[^\W\d_]")
REPEATED = re.compile(r"([^\W\d_])\1\1")
NOISE = re.compile(r"[^\w\n]+|_+")
EDGE = re.compile(r"^[^\w@$!|+€*(]+|[^\w@$!|+€*(]+$")
#: Near copies: bands of least hashes, their width, and the share of all that agrees; texts of a bucket that may meet in one task.
BANDS, WIDTH, ALIKE, BUCKET = 12, 3, 0.6, 500
SALTS = K.mix(np.arange(1, BANDS * WIDTH + 1, dtype=np.uint64))[:, None]
#: Words, n-grams or readings that a task holds at a time.
HELD = 200_000
SWAP, DROP, SQUEEZE, JOIN = math.log(0.05), math.log(0.02), math.log(0.2), math.log(0.05)
#: Characters as the gate of runs sees them: lower case, a sign as the letter that it stands for, i for l, other signs and blanks gone (0).
SKELETON = np.array([ord(c.lower()) if (c := chr(i)).isalnum() and len(c.lower()) == 1 else i * c.isalnum() for i in range(1 << 16)], np.uint32)
for _sign, _letters in STANDS_FOR.items():
    SKELETON[ord(_sign)] = ord(_letters[0]) if _sign != "*" else 0
SKELETON[[ord("l"), ord("L")]] = ord("i")


def trigrams(counts: dict[str, int]) -> Counter:
    """How often each occurs in words with their counts, `^` and `$` around each word."""
    out: Counter = Counter()
    for word, n in counts.items():
        s = f"^^{word}$"
        for i in range(len(s) - 2):
            out[s[i : i + 3]] += n
    return out


class CharModel:
    """Character trigrams with additive smoothing, from counts of words or (`three`) of trigrams."""

    def __init__(self, counts: dict[str, int], smooth: float = 0.05, three: dict[str, int] | None = None):
        self.three, self.two = Counter(trigrams(counts) if three is None else three), Counter()
        for x, n in self.three.items():
            self.two[x[:2]] += n
        self.smooth, self.alphabet = smooth, 64

    def log(self, before: str, c: str) -> float:
        return math.log((self.three[before + c] + self.smooth) / (self.two[before] + self.smooth * self.alphabet))


def lattice(run: str) -> list[list[tuple[str, float]]]:
    """Readings (piece, cost) of each stretch of equal characters: signs as letters, repetitions shortened, separators and blanks dropped or kept."""
    out = []
    for m in re.finditer(r"(.)\1*", run, flags=re.DOTALL):
        c, n = m.group()[0], len(m.group())
        if c == " ":
            options = [(" ", 0.0), ("", JOIN)]
        elif c.isalpha():
            options = [(c * n, 0.0)] + [(c, SQUEEZE)] * (n > 1) + [(c * 2, SQUEEZE)] * (n > 2)
        else:
            options = []
            for to in STANDS_FOR.get(c, ""):
                options += [(to * n, SWAP * n)] + [(to, SWAP)] * (n > 1)
            options.append((c * n, 0.0) if c.isdigit() else ("", DROP if c in STANDS_FOR else 0.0))
        out.append(options)
    return out


def restore(run: str, model: CharModel) -> str:
    """The most likely words behind `run`, words parted by single blanks: the best path through its lattice."""
    paths: dict[str, tuple[float, str]] = {"^^": (0.0, "")}
    for options in lattice(run):
        grown: dict[str, tuple[float, str]] = {}
        for end, (score, text) in paths.items():
            for piece, cost in options:
                state, value = end, score + cost
                for x in piece:
                    value += model.log(state, "$" if x == " " else x)
                    state = "^^" if x == " " else state[1] + x
                if state not in grown or value > grown[state][0]:
                    grown[state] = (value, text + piece)
        paths = grown
    return max((score + model.log(end, "$"), text) for end, (score, text) in paths.items())[1]


def plain(text: str) -> str:
    """Lower case without signs; line ends stay."""
    return NOISE.sub("", text.lower())


def disguised(words: list[str]) -> Iterator[tuple[int, str]]:
    """(place, trimmed word) of words that may need restoring: a letter and a sign at any place, or a long repetition."""
    for i, w in enumerate(words):
        if SIGN.search(w) and LETTER.search(w) or REPEATED.search(w):
            yield i, EDGE.sub("", w)


def spaced(words: list[str]) -> list[str]:
    """Runs of three or more one-character words."""
    out, run = [], []
    for w in [*words, "  "]:
        if len(w) == 1:
            run.append(w)
        else:
            if len(run) > 2:
                out.append(" ".join(run))
            run = []
    return out


def grams(word: str) -> set[str]:
    s = f"^{word}$"
    out = {s}
    for n in range(4, 8):
        out.add(s[:n])
        out.add(s[-n:])
    for n in (4, 5, 6):
        out.update(s[i : i + n] for i in range(1, len(s) - n))
    return {x for x in out if len(x) > 3}


def skeleton(text: str) -> tuple[str, np.ndarray]:
    """(letters, their places): signs read as letters, others gone, repetitions once."""
    x = np.frombuffer(text.encode("utf-32-le"), np.uint32)
    x = np.where(x < len(SKELETON), SKELETON[np.minimum(x, len(SKELETON) - 1)], x)
    at = np.flatnonzero(x)
    once = np.ones(len(at), dtype=bool)
    once[1:] = x[at[1:]] != x[at[:-1]]
    at = at[once]
    return x[at].astype("<u4").tobytes().decode("utf-32-le"), at


class Model:
    """The character model, the chosen n-grams with their share of toxic documents, and the share without any."""

    def __init__(self, chars: CharModel, lexicon: dict[str, float], rest: float):
        self.chars, self.lexicon, self.rest = chars, lexicon, rest
        self.automaton = self.gate = None

    def __getstate__(self):
        return {**self.__dict__, "automaton": None, "gate": None}

    def hits(self, words: list[str]) -> list[tuple[int, str]]:
        """(place of a word, n-gram in it)."""
        if not self.lexicon or not words:
            return []
        if self.automaton is None:
            import ahocorasick

            self.automaton = ahocorasick.Automaton()
            for g in self.lexicon:
                self.automaton.add_word(g, g)
            self.automaton.make_automaton()
        text = "^" + "$\n^".join(words) + "$"
        ends = [at for at, c in enumerate(text) if c == "\n"] if len(words) < 64 else np.flatnonzero(np.frombuffer(text.encode("utf-32-le"), np.uint32) == 10)
        return [(int(np.searchsorted(ends, at)), g) for at, g in self.automaton.iter(text)]

    def runs(self, w: K.Words) -> list[tuple[int, int]]:
        """(first, last word) of the runs within a text that an n-gram of the lexicon lies across, blanks, signs and repetitions set aside, with the single letters around; each also with the words beside it."""
        if self.gate is None and self.lexicon:
            import ahocorasick

            self.gate = ahocorasick.Automaton(ahocorasick.STORE_LENGTH)
            for g in self.lexicon:
                bare = skeleton(g.strip("^$"))[0]
                if len(bare) > 1:
                    self.gate.add_word(bare)
            self.gate.make_automaton()
        if not self.lexicon or not len(self.gate) or not len(w.start):
            return []
        seen, at = skeleton(w.data.tobytes().decode("utf-8"))
        at = np.flatnonzero(w.data & 0xC0 != 0x80)[at]  # of characters, in bytes
        found = np.array(list(self.gate.iter(seen)), dtype=np.int64).reshape(-1, 2)
        ends, sizes = found[:, 0], found[:, 1]
        a = np.searchsorted(w.start, at[ends - sizes + 1], side="right") - 1
        b = np.searchsorted(w.start, at[ends], side="right") - 1
        across = (a < b) & (np.searchsorted(w.first, a, side="right") == np.searchsorted(w.first, b, side="right"))
        text = np.searchsorted(w.first, a[across], side="right")
        low, high = w.first[text - 1].tolist(), (w.first[text] - 1).tolist()
        letter = np.diff(np.searchsorted(np.flatnonzero(w.data & 0xC0 != 0x80), np.stack((w.start, w.end)), side="left"), axis=0)[0] == 1
        out = set()
        for x, y, lo, hi in zip(a[across].tolist(), b[across].tolist(), low, high, strict=True):
            while x > lo and letter[x - 1]:
                x -= 1
            while y < hi and letter[y + 1]:
                y += 1
            out.update(((x, y), (max(lo, x - 1), min(hi, y + 1))))
        return sorted(out)

    def score(self, found: set[str]) -> float:
        miss = 1.0
        for g in found:
            miss *= 1.0 - self.lexicon[g]
        return 1.0 - miss if found else self.rest


def least_hashes(own: np.ndarray) -> np.ndarray:
    """One 32-bit minimum per salt of a set of shingles; two sets agree in a share of them near their Jaccard similarity."""
    low = K.mix(own[None, :] ^ SALTS).min(axis=1) if len(own) else SALTS[:, 0]
    return (low >> U64(32)).astype(np.uint32)


def said(text: str) -> tuple[list[str], list[str]]:
    """(different plain words, words and runs that may need restoring) of a text."""
    raw = text.lower().split()
    kinds = set(raw)
    return sorted({w for w in map(plain, kinds) if w}), [*(w for _, w in disguised(sorted(kinds))), *spaced(raw)]


def with_meant(words: list[str], odd: list[str], chars: CharModel, meant: dict[str, list[str]]) -> set[str]:
    """The words of a text, and those that its odd ones may stand for; `meant` keeps the readings found."""
    out = set(words)
    for w in odd:
        if w not in meant:
            if len(meant) >= HELD:
                meant.clear()
            meant[w] = restore(w, chars).split(" ")
        out.update(meant[w])
    return out


def telling(a: float, b: float, base: float, bar: float, purity: float) -> bool:
    """Whether what is in `a` toxic and `b` other texts is toxic far more often than chance allows."""
    share = a / (a + b) if a else 0.0
    return share > purity and a * math.log(share / base) + (b * math.log((1 - share) / (1 - base)) if b else 0.0) > bar


def chosen(held: list[tuple[list[str], int]], strong: dict[str, tuple[int, int]], base: float, bar: float, purity: float) -> tuple[dict[str, float], int]:
    """(lexicon, toxic texts that it covers), from how many toxic texts hold which words with a strong n-gram, all such words of a text together.

    An n-gram must tell by the texts that hold words which those chosen before it leave. What it
    still tells only falls, so the best one is looked at again only when it comes up.
    """
    places: dict[str, list[int]] = defaultdict(list)
    for i, (words, _) in enumerate(held):
        for w in words:
            places[w].append(i)
    where = {w: np.array(x, np.int64) for w, x in places.items()}
    texts = np.array([n for _, n in held], np.int64)
    within: dict[str, list[str]] = defaultdict(list)
    for w in where:
        for g in grams(w):
            if g in strong:
                within[g].append(w)
    left = set(where)

    def rest(g: str) -> int:
        own = [where[w] for w in within[g] if w in left]
        return int(texts[np.unique(np.concatenate(own))].sum()) if own else 0  # words of one text are no independent signs

    def order(g: str, a: int) -> tuple[float, int, list[int], str, int]:
        return -a / (1 + strong[g][1]), len(g), [-ord(c) for c in g], g, a

    queue = [order(g, rest(g)) for g in within]
    heapq.heapify(queue)
    lexicon: dict[str, float] = {}
    covered = np.zeros(len(held), dtype=bool)
    while queue:
        *_, g, a = heapq.heappop(queue)
        now = rest(g)
        if not telling(now, strong[g][1], base, bar, purity):
            continue
        if now < a:
            heapq.heappush(queue, order(g, now))
            continue
        lexicon[g] = (now + base) / (now + strong[g][1] + 1)
        for w in within[g]:
            covered[where[w]] = True
            left.discard(w)
    return lexicon, int(texts[covered].sum())


def alone(rows: list[tuple[int, int, np.ndarray]]) -> list[int]:
    """Prints, of (print, toxic, least hashes), that stay: see `_alone`."""
    first: dict[tuple, tuple[int, np.ndarray]] = {}
    own = {}
    for print_, toxic, low in rows:
        own[print_] = [(toxic, b, *low[b * WIDTH : (b + 1) * WIDTH].tolist()) for b in range(BANDS)]
        for key in own[print_]:
            first[key] = min(first.get(key, (print_, low)), (print_, low), key=lambda x: x[0])
    return [print_ for print_, _, low in rows if not any(p < print_ and (low == x).sum() >= ALIKE * len(low) for p, x in map(first.get, own[print_]))]


def fit(rows: list[tuple[str, int]], error: float = 0.05, purity: float = 0.85) -> Model:
    """What `train` gives, for (text, toxic) rows in memory."""
    votes: dict[str, list[int]] = defaultdict(list)
    for text, toxic in rows:
        votes[text or ""].append(bool(toxic))
    once = {print_of(text): (text, int(2 * sum(v) >= len(v))) for text, v in votes.items()}
    stay = alone([(p, toxic, low_of(text)) for p, (text, toxic) in once.items()])
    docs = [(*said(once[p][0]), once[p][1]) for p in stay]
    counts = Counter(w for words, _, _ in docs for w in words)
    chars = CharModel({w: c for w, c in counts.items() if w.isalpha()})
    total = Counter(toxic for *_, toxic in docs)
    if not total[0] or not total[1]:
        return Model(chars, {}, float(bool(total[1])))
    meant: dict[str, list[str]] = {}
    sides: tuple[Counter, Counter] = Counter(), Counter()
    full = [(with_meant(words, odd, chars, meant), toxic) for words, odd, toxic in docs]
    for words, toxic in full:
        sides[toxic].update(words)
    base = total[1] / (total[0] + total[1])
    p, n = Counter(), Counter()
    for side, out in ((sides[1], p), (sides[0], n)):
        for w, c in side.items():
            for g in grams(w):
                out[g] += c
    bar = math.log(max(1, len(p)) / error)
    strong = {g: (a, n[g]) for g, a in p.items() if telling(a, n[g], base, bar, purity)}
    marked = Counter(tuple(sorted(w for w in words if not strong.keys().isdisjoint(grams(w)))) for words, toxic in full if toxic)
    lexicon, covered = chosen([(list(x), c) for x, c in marked.items() if x], strong, base, bar, purity)
    open_ = total[1] - covered
    return Model(chars, lexicon, (open_ + base) / (open_ + total[0] + 1))


def print_of(text: str) -> int:
    return int.from_bytes(hashlib.blake2b(text.encode("utf-8"), digest_size=8).digest(), "little", signed=True)


def low_of(text: str) -> np.ndarray:
    data, off = text_bytes(pa.array([text], pa.string()))
    return least_hashes(next(K.sets(K.words(data, off, K.LOWER), 3)))


def _reader(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Per labelled row (text, toxic): its print, label, least hashes, words and odd words."""
    for batch in batches:
        data, off = text_bytes(batch.column(0))
        for lo, hi in slices(off, 1 << 20):
            sets = K.sets(K.words(data, off[lo : hi + 1], K.LOWER), 3)
            out: tuple[list, ...] = [], [], [], []
            for text, own in zip(batch.column(0).slice(lo, hi - lo).to_pylist(), sets, strict=True):
                words, odd = said(text or "")
                for x, y in zip(out, (print_of(text or ""), least_hashes(own).tobytes(), "\n".join(words), "\n".join(odd)), strict=True):
                    x.append(y)
            columns = [pa.array(out[0], pa.int64()), batch.column(1).slice(lo, hi - lo), pa.array(out[1], pa.binary()), pa.array(out[2], pa.string()), pa.array(out[3], pa.string())]
            yield pa.RecordBatch.from_arrays(columns, ["print", "toxic", "low", "words", "odd"])


def _banded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Per text (print, toxic, low) a row for each band of its least hashes; `bucket` hashes label, band and values."""
    salts = K.mix(np.arange(1, 2 * BANDS + 1, dtype=np.uint64)).reshape(2, BANDS)
    for batch in batches:
        low = np.frombuffer(b"".join(batch.column(2).to_pylist()), np.uint32).reshape(-1, BANDS, WIDTH).astype(U64)
        bucket = salts[batch.column(1).to_numpy()]
        for j in range(WIDTH):
            bucket = K.mix(bucket ^ low[:, :, j]) + U64(j)
        row = pa.array(np.repeat(np.arange(batch.num_rows), BANDS))
        yield pa.RecordBatch.from_arrays([batch.column(0).take(row), pa.array(bucket.reshape(-1).view(np.int64))], ["print", "bucket"])


def _alike(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Prints of (print, low, first) whose least hashes agree with `first` in a share ALIKE."""
    for batch in batches:
        a, b = (np.frombuffer(b"".join(batch.column(i).to_pylist()), np.uint32).reshape(-1, BANDS * WIDTH) for i in (1, 2))
        yield pa.RecordBatch.from_arrays([batch.column(0).filter(pa.array((a == b).sum(axis=1) >= ALIKE * BANDS * WIDTH))], ["print"])


def _alone(texts: DataFrame) -> DataFrame:
    """(row, toxic) of one row of each text that is no near copy of the text of the smallest print, of its label, in one of its buckets.

    A text's label is what at least half of its rows say. Copies are found by least hashes of
    three-word shingles: they agree in a band, and in a share ALIKE of all. Buckets of many texts are dealt over tasks.
    """
    once = texts.groupBy("print").agg((2 * F.sum("toxic") >= F.count("*")).cast("int").alias("toxic"), F.min(F.struct("row", "low")).alias("first"))
    once = staged(once.select("print", "toxic", "first.low", "first.row"), "toxicity-once")
    banded = once.select("print", "toxic", "low").mapInArrow(tidied(_banded), "print bigint, bucket bigint")
    first = banded.groupBy("bucket").agg(F.min("print").alias("least"), F.count("*").alias("texts")).where("texts > 1")
    first = staged(first.select("bucket", "least", F.ceil(F.col("texts") / BUCKET).alias("deals")), "toxicity-buckets")
    spread = F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("deals") - 1)).alias("deal")
    often = F.broadcast(first.where("deals > 1").select("bucket", F.col("deals").alias("many")))
    dealt = banded.join(often, "bucket", "left").withColumn("deal", F.pmod(F.xxhash64("print"), F.coalesce("many", F.lit(1))))
    pairs = dealt.join(first.select("bucket", "least", spread), ["bucket", "deal"]).where("print > least").groupBy("print", "least").agg(F.min("deal").alias("deal"))
    tops = first.groupBy("least").agg(F.max("deals").alias("deals")).join(once.select(F.col("print").alias("least"), F.col("low").alias("first")), "least")
    met = pairs.join(once.select("print", "low"), "print").join(tops.select("least", "first", spread), ["least", "deal"])
    copies = met.select("print", "low", "first").mapInArrow(tidied(_alike), "print bigint").distinct()
    return once.join(copies, "print", "left_anti").select("row", "toxic")


def _summed(df: DataFrame, counted: Callable[[Iterator[tuple]], Iterator[tuple[str, int, int]]], key: str) -> DataFrame:
    """(key, p, n): what `counted` yields for the rows of each task, added up, at most HELD keys at a time."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, list[int]] = {}

        def told() -> pa.RecordBatch:
            columns = [pa.array(list(held), pa.string()), *(pa.array([x[i] for x in held.values()], pa.int64()) for i in (0, 1))]
            held.clear()
            return pa.RecordBatch.from_arrays(columns, [key, "p", "n"])

        for x, p, n in counted(row for b in batches for row in zip(*(c.to_pylist() for c in b.columns), strict=True)):
            own = held.get(x)
            if own is None:
                if len(held) >= HELD:
                    yield told()
                held[x] = [p, n]
            else:
                own[0] += p
                own[1] += n
        yield told()

    return df.mapInArrow(tidied(run), f"{key} string, p bigint, n bigint").groupBy(key).agg(F.sum("p").alias("p"), F.sum("n").alias("n"))


def _lines(text: str) -> list[str]:
    return text.split("\n") if text else []


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", error: float = 0.05, purity: float = 0.85) -> Model:
    """Fits on every labelled document: texts are read, counted and compared where they lie.

    Of exact and near copies of one label one text counts, as they are no independent signs
    (see `_alone`). Labels that are null count as none. Only character trigrams, telling n-grams
    and, in one task, the different sets of telling words in toxic texts come together.
    """
    spark = docs.sparkSession
    chosen_ = labels.where("toxic is not null").select(F.col(id_col), (F.col("toxic") != 0).cast("int").alias("toxic"))
    if chosen_.count() <= BROADCAST_ROWS:
        chosen_ = F.broadcast(chosen_)
    rows = docs.select(F.col(id_col), F.col(text_col).cast("string").alias("text")).join(chosen_, id_col).select("text", "toxic")
    read = rows.mapInArrow(tidied(_reader), "print bigint, toxic int, low binary, words string, odd string").withColumn("row", F.monotonically_increasing_id())
    texts = staged(read, "toxicity-texts")
    one = staged(_alone(texts), "toxicity-alone")
    total = Counter({r["toxic"]: r["count"] for r in one.groupBy("toxic").count().collect()})
    kept = texts.drop("toxic", "print", "low").join(F.broadcast(one) if sum(total.values()) <= BROADCAST_ROWS else one, "row").select("words", "odd", "toxic")

    def of_letters(given: Iterator[tuple]) -> Iterator[tuple[str, int, int]]:
        words: Counter = Counter()
        for text, _, _ in given:
            words.update(filter(str.isalpha, _lines(text)))
            if len(words) >= HELD:
                yield from ((g, c, 0) for g, c in trigrams(words).items())
                words.clear()
        yield from ((g, c, 0) for g, c in trigrams(words).items())

    with small_batches(spark):
        chars = CharModel({}, three={r["gram"]: r["p"] for r in _summed(kept, of_letters, "gram").collect()})
    if not total[0] or not total[1]:
        return Model(chars, {}, float(bool(total[1])))
    base = total[1] / (total[0] + total[1])

    def of_words(given: Iterator[tuple]) -> Iterator[tuple[str, int, int]]:
        meant: dict[str, list[str]] = {}
        for text, odd, toxic in given:
            for w in with_meant(_lines(text), _lines(odd), chars, meant):
                yield w, toxic, 1 - toxic

    def of_grams(given: Iterator[tuple]) -> Iterator[tuple[str, int, int]]:
        for w, p, n in given:
            for g in grams(w):
                yield g, p, n

    words = staged(_summed(kept, of_words, "word"), "toxicity-words")
    toxic_grams = staged(_summed(words, of_grams, "gram").where("p > 0"), "toxicity-grams")
    bar = math.log(max(1, toxic_grams.count()) / error)
    often = toxic_grams.where(F.col("p") > purity * (F.col("p") + F.col("n"))).where(F.col("p") * math.log(1 / base) > bar)
    strong = {r["gram"]: (r["p"], r["n"]) for r in often.collect() if telling(r["p"], r["n"], base, bar, purity)}

    def of_sets(given: Iterator[tuple]) -> Iterator[tuple[str, int, int]]:
        meant: dict[str, list[str]] = {}
        tells: dict[str, bool] = {}
        for text, odd, _ in given:
            own = with_meant(_lines(text), _lines(odd), chars, meant)
            if len(tells) >= HELD:
                tells.clear()
            for w in own:
                if w not in tells:
                    tells[w] = not strong.keys().isdisjoint(grams(w))
            if marked := sorted(w for w in own if tells[w]):
                yield "\n".join(marked), 1, 0

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [(text.split("\n"), n) for b in batches for text, n in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True)]
        yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(chosen(held, strong, base, bar, purity))], pa.binary())], ["found"])

    sets = _summed(kept.where("toxic = 1"), of_sets, "marked").select("marked", "p")
    found = sets.repartition(1).mapInArrow(tidied(run), "found binary").first()
    lexicon, covered = pickle.loads(found["found"]) if found else ({}, 0)
    open_ = total[1] - covered
    return Model(chars, lexicon, (open_ + base) / (open_ + total[0] + 1))


def scored(docs: DataFrame, model: Model, threshold: float = 0.3, id_col: str = "doc_id", text_col: str = "text", keep: list[str] | None = None) -> DataFrame:
    """One row per document: the columns in `keep` (default: the id alone), score, predicted (score >= threshold).

    score: share of toxic documents among those with the n-grams found, put together as
    independent reasons; null, empty and clean texts get the share without any. Whole texts
    are read, of any length. Repeated rows and null ids are kept; an empty table gives no
    rows; columns not kept are ignored.
    """
    keep = keep or [id_col]
    kept = text_col in keep and isinstance(docs.schema[text_col].dataType, T.StringType)  # a text travels once
    where = keep.index(text_col) if kept else len(keep)
    named = docs.select(*keep, *([] if kept else [F.col(text_col).cast("string").alias("scanned text")]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, off = text_bytes(batch.column(where))
            out = np.full(batch.num_rows, model.rest)
            for lo, hi in slices(off, 2 << 20):
                found: dict[int, set[str]] = defaultdict(set)
                w = K.words(data, off[lo : hi + 1], K.LOWER)
                kinds, first, inverse = np.unique(w.hash, return_index=True, return_inverse=True)
                raw = w.data.tobytes()
                # every whole word once; slices may end inside no character, as blanks are ASCII
                unique = [raw[s:e].decode("utf-8").lower() for s, e in zip(w.start[first].tolist(), w.end[first].tolist(), strict=True)]
                hits: dict[int, set[str]] = defaultdict(set)
                for at, g in model.hits(NOISE.sub("", "\n".join(unique)).split("\n") if unique else []):
                    hits[at].add(g)
                odd = [(at, restore(x, model.chars)) for at, x in disguised(unique)]
                for at, g in model.hits([x for _, x in odd]):
                    hits[odd[at][0]].add(g)
                if hits:
                    marked = np.zeros(len(kinds), dtype=bool)
                    marked[list(hits)] = True
                    places = np.flatnonzero(marked[inverse])
                    for t, at in zip((np.searchsorted(w.first, places, side="right") - 1).tolist(), inverse[places].tolist(), strict=True):
                        found[t] |= hits[at]
                for a, b in model.runs(w):
                    t = int(np.searchsorted(w.first, a, side="right")) - 1
                    run = " ".join(raw[s:e].decode("utf-8").lower() for s, e in zip(w.start[a : b + 1].tolist(), w.end[a : b + 1].tolist(), strict=True))
                    found[t] |= {g for _, g in model.hits(restore(EDGE.sub("", run), model.chars).split(" "))}
                for t, names in found.items():
                    out[lo + t] = model.score(names)
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(keep)], pa.array(out, pa.float64())], [*keep, "score"])

    schema = T.StructType([*(T.StructField(c, docs.schema[c].dataType) for c in keep), T.StructField("score", T.DoubleType())])
    return named.mapInArrow(tidied(run), schema).withColumn("predicted", (F.col("score") >= threshold).cast("int"))
