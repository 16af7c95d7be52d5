"""The pipeline against its plain version: each stage's decisions on the stage's own input."""

import os
import re
from collections import Counter

import numpy as np
import pytest

import corpus_pipeline
from bandsample.llm import common

WORD = re.compile(r"[^\x20\x09-\x0D]+")
COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def grams(text):
    w = WORD.findall(text)
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())


def test_stages(spark, sf):
    docs = common.parquet(spark, sf, "documents").select(*COLUMNS)
    seen = [{r.doc_id: r.text for r in docs.collect()}]
    kept = []
    for name, stage in corpus_pipeline.STAGES:
        docs = common.Staged(stage(spark, docs, sf), "test").df
        assert docs.columns[:5] == COLUMNS
        kept.append(docs.collect())
        seen.append({r.doc_id: r.text for r in kept[-1]})
    whole, known, unique, cut, mixed, pieces = seen
    assert set(known) <= set(whole) and len(known) > 0.98 * len(whole)
    # near copies: the smallest of every linked group stays, and no two that stay are linked
    sets = {i: grams(t) for i, t in known.items()}
    index = {}
    for i, g in sets.items():
        for x in g:
            index.setdefault(x, []).append(i)
    linked = {i: {j for x in sets[i] for j in index[x] if j != i and 10 * len(sets[i] & sets[j]) >= 8 * len(sets[i] | sets[j])} for i in sets}
    root = {}
    for i in sorted(sets):
        todo = [i] if i not in root else []
        while todo:
            x = todo.pop()
            if x not in root:
                root[x] = i
                todo += linked[x]
    assert set(unique) == {i for i in sets if root[i] == i}
    # repeated passages: words covered by a 50-word window of a smaller id go
    low, split = {}, {i: WORD.findall(t) for i, t in unique.items()}
    for i, w in split.items():
        for a in range(len(w) - 49):
            key = tuple(w[a : a + 50])
            low[key] = min(low.get(key, i), i)
    want = {}
    for i, w in split.items():
        gone = {j for a in range(len(w) - 49) if low[tuple(w[a : a + 50])] < i for j in range(a, a + 50)}
        left = [x for j, x in enumerate(w) if j not in gone]
        if left or not gone:
            want[i] = left
    assert {i: WORD.findall(t) for i, t in cut.items()} == want
    copies = Counter(r.doc_id for r in kept[3])
    assert max(copies.values()) <= 3 and set(copies) <= set(cut)
    assert Counter(r.doc_id for r in kept[4]) == copies and all(r.lossless for r in kept[4])


def odd_documents(spark):
    w = lambda n, seed: " ".join(f"{x}" for x in np.random.default_rng(seed).choice(["house", "garden", "water", "the", "and", "of", "window", "green"], n))
    base = w(90, 1)
    texts = [base, base, base + " end", None, "", " \n ", "one", w(60, 2), w(20000, 3), w(12, 4) + " " + base[: len(base) - 20], "12 34"]
    rows = [(i, t, "en" if i % 2 else None, None if i % 3 else "b", 5, "x", 1, 2, 3, "r") for i, t in enumerate(texts)]
    rows += [(7, texts[7], "en", "b", 5, "x", 1, 2, 3, "r"), (None, base, "en", "b", None, "x", 1, 2, 3, "r"), (None, None, None, None, None, None, None, None, None, None)]
    extra = "row string, n_removed long, copies long, cut_words long, piece_key string"
    return spark.createDataFrame(rows, f"doc_id long, text string, lang string, source string, n_chars long, {extra}")


@pytest.mark.parametrize("name, stage", corpus_pipeline.STAGES)
def test_stages_take_odd_rows(spark, sf, name, stage):
    docs = odd_documents(spark)
    out = stage(spark, docs, sf)
    assert out.columns[: len(docs.columns)] == docs.columns
    rows, texts = out.collect(), Counter((r.doc_id, r.text) for r in docs.collect())
    got = Counter((r.doc_id, r.text) for r in rows)
    empty = {3, 4, 5}
    if name == "language":
        assert not got - texts and not {i for i, _ in got} & (empty | {10})
    elif name == "near copies":
        assert not got - texts and {i for i, _ in got} >= {0, 6, 8, 10, *empty} and not {i for i, _ in got} & {1, 2}
        assert sum(n for (i, _), n in got.items() if i is None) == 2 and got[7, dict(texts.keys())[7]] == 1
    elif name == "repeated passages":
        kept = {r.doc_id: r for r in rows if r.doc_id is not None}
        assert empty <= set(kept) and 1 not in kept and WORD.findall(kept[2].text) == WORD.findall(kept[2].text)[:1] and kept[9].n_chars == len(kept[9].text)
        assert {(r.row, r.n_removed, r.copies, r.cut_words) for r in kept.values()} == {("x", 1, 2, 3)}
    elif name == "mixing":
        assert not {r.doc_id for r in rows} & empty and all(n <= 3 * texts[k] for k, n in got.items())
    else:
        assert got == texts and all(r.lossless for r in rows)
    assert stage(spark, docs.limit(0), sf).count() == 0


def test_run_drops_what_it_wrote_on_its_way(spark, sf):
    common.clear_staged(spark)
    out = corpus_pipeline.run(spark, sf)
    assert out.count() > 0
    left = os.listdir(common._staged_root(spark).removeprefix("file://"))
    assert len(left) == 1 and left[0].startswith("mixing")


def test_run_is_all_stages(spark, sf):
    out = corpus_pipeline.run(spark, sf)
    assert out.count() > 0 and "piece_ids" in out.columns and corpus_pipeline.ORACLE_SQL is None
