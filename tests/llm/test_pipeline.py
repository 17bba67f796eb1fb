"""The pipeline's stages, one after the other, against brute force on the smallest tables."""

import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

pytest.importorskip("pathrank._tokenizer_assets")
SF = "/root/testdata/sf0.001"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def ascii_lower(s):
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in s)


def shingles(text, k=5):
    w = WORD.findall(ascii_lower(text or ""))
    return {tuple(w[j : j + k]) for j in range(len(w) - k + 1)} if len(w) >= k else ({tuple(w)} if w else set())


def test_stages_against_brute_force(spark):
    from tokenizers import Tokenizer

    import corpus_pipeline as pipeline
    from pathrank.llm.mixing import fair_targets
    from pathrank.llm.queries import bpe_path
    from pathrank.llm.shared import staged

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    after = [docs]
    for name, stage in pipeline.STAGES:
        after.append(staged(stage(spark, after[-1], SF), f"test-{name}"))
        if name != "token_files":
            assert after[-1].columns == pipeline.COLUMNS
    rows = [{r["doc_id"]: r for r in x.collect()} for x in after[:4]]

    labels = {r["doc_id"]: r["toxic"] for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    gone = set(rows[0]) - set(rows[1])
    assert all(labels.get(i, 1) == 1 for i in gone) and len(gone) < len(rows[0]) // 4

    sets = {i: shingles(r["text"]) for i, r in rows[1].items()}
    up = {i: i for i in sets}

    def top(i):
        while up[i] != i:
            i = up[i]
        return i

    for i in sorted(sets):
        for j in sorted(sets):
            if j < i and sets[i] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
                a, b = top(i), top(j)
                up[max(a, b)] = min(a, b)
    assert set(rows[2]) == {i for i in sets if top(i) == i}

    letters = lambda t: re.sub(r"[\x00-/:-@\[-`{-\x7f]", " ", ascii_lower(t or "")).split()
    bags = lambda w: Counter(tuple(w[j : j + 5]) for j in range(len(w) - 4))
    items = [letters(r["text"]) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    at = defaultdict(set)
    for n, item in enumerate(items):
        for s in bags(item):
            at[s].add(n)
    dirty = set()
    for i, r in rows[2].items():
        w = letters(r["text"])
        for n in {n for s in bags(w) for n in at[s]}:
            target, size = bags(items[n]), len(items[n])
            if any(sum((own & target).values()) >= 0.8 * sum((own | target).values()) for s in range(max(1, len(w) - size + 1)) for own in [bags(w[s : s + size])]):
                dirty.add(i)
    assert set(rows[3]) == set(rows[2]) - dirty

    size = {i: len(WORD.findall(r["text"] or "")) for i, r in rows[3].items()}
    often = Counter(r["doc_id"] for r in after[4].collect())
    assert all(1 <= n <= 3 for n in often.values()) and set(often) <= set(size)
    held, taken = Counter(), Counter()
    for i, r in rows[3].items():
        held[r["source"]] += size[i]
        taken[r["source"]] += size[i] * often[i]
    names = sorted(held)
    for s, t in zip(names, fair_targets([held[s] for s in names], [(1, 2, 3)[k % 3] for k in range(len(names))], sum(held.values()), 3), strict=True):
        assert abs(taken[s] - t) <= max(size[i] for i, r in rows[3].items() if r["source"] == s) / 2 + 1

    library = Tokenizer.from_file(bpe_path())
    want, start = [], 0
    for i, n in sorted(often.items()):
        ids = [*library.encode(rows[3][i]["text"] or "", add_special_tokens=False).ids, 0]
        for _ in range(n):
            want.append((i, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
            start += len(ids)
    assert sorted(map(tuple, after[5].select("doc_id", "start", "n_tokens", "ids_crc32").collect()), key=lambda r: r[1]) == want


def test_rows_without_an_id_and_rows_that_share_one(spark):
    import corpus_pipeline as pipeline
    from pathrank.llm.mixing import mix

    words = [f"w{i}" for i in range(400)]
    text = lambda i: " ".join(words[10 * i : 10 * i + 10])
    data = [(None, text(0)), (None, text(1)), (None, None), (1, text(2)), (1, text(3)), (1, text(3)), (2, text(2)), (3, text(3) + " x"), (4, ""), (5, None), (5, text(4)), (5, ""), (6, text(4)), (7, " ")]
    docs = spark.createDataFrame([(i, t, "en", ["a", "b", None][n % 3], n) for n, (i, t) in enumerate(data)], ", ".join(["doc_id bigint, text string, lang string, source string, n_chars bigint"]))
    docs = pipeline.staged(docs, "test-odd-rows")
    kept = Counter((r["doc_id"], r["text"]) for r in pipeline.one_of_each_group(spark, docs, SF).collect())
    assert kept == Counter({(None, text(0)): 1, (None, text(1)): 1, (None, None): 1, (1, text(2)): 1, (1, text(3)): 1, (4, ""): 1, (5, None): 1, (5, text(4)): 1, (5, ""): 1, (7, " "): 1})

    taken = Counter()
    for r in mix(docs, keep=["n_chars"]).collect():
        taken[r["kept"]["n_chars"]] += r["taken"] // r["size"] if r["size"] else 1
    mixed = Counter(r["n_chars"] for r in pipeline.mix_sources(spark, docs, SF).collect())
    assert mixed == +taken
    assert all(n <= 3 for n in mixed.values()) and {2, 8, 9, 11, 13} <= set(mixed) and any(n in mixed for n in (0, 1))
