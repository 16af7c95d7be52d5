"""Small tables with nulls, empty and long texts, repeats, ties and clashing columns, and plain versions."""

import hashlib
import math
import re
import unicodedata
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from bandsample.llm import graph, language_id, line_quality, matroska, mixing, near_join, piece_sampling, sharding, substring_dedup, toxicity, url_rules
from bandsample.llm.common import Words, parquet

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, row_key string, ord string, size string, _key string, copies string"


def words(n, seed, size=400):
    rng = np.random.default_rng(seed)
    return [f"w{x}" for x in rng.integers(0, size, n)]


def table(spark, texts, extra=()):
    rows = [(i, t, ["en", "de", None][i % 3], ["b", None, "a", "c"][i % 4], len(t or ""), "x", "y", "z", "k", "c") for i, t in enumerate(texts)]
    return spark.createDataFrame(rows + list(extra), SCHEMA)


@pytest.fixture(scope="module")
def texts():
    base = words(120, 1)
    near = base.copy()
    near[60] = "changed"
    far = base[:60] + words(60, 2)
    return [" ".join(base), " ".join(base), " ".join(near), " ".join(far), None, "", " \n\t ", "one two", "one two", "a b c d e", "Ä ö ▁ \x0b\x1c x", " ".join(words(30000, 3, 10**6)), "shared " + " ".join(base[:55]) + " tail", "!!\n!!\n!!", "日本語 " * 40]


@pytest.fixture(scope="module")
def docs(spark, texts):
    again = [(3, texts[3], "en", "b", 1, "x", "y", "z", "k", "c"), (None, texts[0], "en", "b", 1, "x", "y", "z", "k", "c"), (None, None, None, None, None, None, None, None, None, None)]
    return table(spark, texts, again)


@pytest.fixture(scope="module")
def empty(docs):
    return docs.limit(0)


# -- word scanning ------------------------------------------------------------------


def test_words_are_the_regular_expression(texts):
    w = Words(pa.array(texts))
    got = [w.bytes[a:b].tobytes().decode() for a, b in zip(w.starts, w.ends)]
    assert got == [x for t in texts for x in WORD.findall(t or "")]
    h = w.hashes()
    assert len(set(h.tolist())) == len(set(got))
    assert Words(pa.array([], pa.string())).hashes().size == 0


# -- 1 Matroska ---------------------------------------------------------------------


def test_matroska_round_trip(spark, docs, empty):
    rows = matroska.media_digest(docs).collect()
    assert len(rows) == docs.count()
    want = Counter()
    for t in [r["text"] for r in docs.collect()]:
        raw = (t or "").encode()
        padded = raw + bytes(-len(raw) % 64 or (0 if raw else 64))
        want[len(raw), len(padded), hashlib.sha256(padded).hexdigest(), zlib.crc32(padded[-64:])] += 1
    assert Counter((r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) for r in rows) == want
    assert matroska.media_digest(empty).count() == 0
    media = matroska.stored_media(docs.filter("doc_id = 11"))
    packets = matroska.packet_table(media, "doc_id", "media").orderBy("packet").collect()
    assert {p.lacing for p in packets} >= {"xiph", "fixed", "ebml"}
    blob = media.first()["media"]
    back = b"".join(blob[p.offset : p.offset + p["size"]] for p in packets)
    assert back.rstrip(b"\0").decode() == docs.filter("doc_id = 11").first()["text"]
    assert [p.timestamp_ns for p in packets] == [i * 64_000_000 for i in range(len(packets))]
    cues = matroska.cue_table(media, "doc_id", "media").collect()
    assert {c.cluster_offset for c in cues} == {p.cluster_offset for p in packets}


def test_matroska_reads_what_others_write():
    e = matroska.element
    block = lambda flags, body: b"\x81\x00\x05" + bytes([flags]) + body
    unknown = matroska.write_id(matroska.CLUSTER) + b"\x01" + b"\xff" * 7
    body = e(matroska.TIMESTAMP, 100) + e(0xEC, b"void") + e(matroska.BLOCK_GROUP, e(matroska.BLOCK, block(0, b"abc")), e(matroska.REFERENCE_BLOCK, 1)) + e(matroska.SIMPLE_BLOCK, block(0x86, b"\x01\x83xxxyyy"))
    m = matroska.parse(e(matroska.EBML) + matroska.write_id(matroska.SEGMENT) + b"\xff" + unknown + body + unknown + e(matroska.TIMESTAMP, 7))
    assert m.error is None and len(m.clusters) == 2
    assert [(p.timestamp_ns // 10**6, p.size, p.keyframe, p.lacing) for p in m.packets] == [(105, 3, False, "none"), (105, 3, True, "ebml"), (105, 3, True, "ebml")]
    for bad in (b"", None, b"\0", b"\x1a\x45\xdf\xa3\xff", b"garbage" * 9):
        assert matroska.parse(bad).packets == []
    for value in (0, 1, -1, 62, 63, -63, -64, 8190, -8191, 10**6):
        raw = matroska.write_signed_vint(value)
        assert matroska.signed_vint(raw, 0) == (value, len(raw))


# -- 2 near join --------------------------------------------------------------------


def grams(text):
    w = WORD.findall(text or "")
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())


@pytest.mark.parametrize("few", [0, 10**6])
def test_components(spark, monkeypatch, few):
    monkeypatch.setattr(graph, "FEW_EDGES", few)
    rng = np.random.default_rng(15)
    edges = [(int(a), int(b)) for a, b in rng.integers(0, 400, (260, 2))] + [(i, i + 1) for i in range(500, 560)] + [(900, int(x)) for x in range(600, 700)]
    root = {x: x for e in edges for x in e}
    for _ in range(len(root)):
        for a, b in edges:
            root[a] = root[b] = min(root[a], root[b])
    got = [(r.node, r.root) for r in graph.components(spark.createDataFrame(edges, "a long, b long")).collect()]
    linked = {x for a, b in edges if a != b for x in (a, b)}
    assert sorted(got) == sorted((x, root[x]) for x in linked)
    assert graph.components(spark.createDataFrame([], "a long, b long")).count() == 0


@pytest.mark.parametrize("few", [0, 10**6])
def test_near_join_equals_all_pairs(spark, texts, empty, monkeypatch, few):
    monkeypatch.setattr(graph, "FEW_EDGES", few)
    more = [" ".join(words(100, 50)) for _ in range(3)]
    for i in range(40):  # one group of near copies
        w = words(100, 51)
        w[i] = f"own{i}"
        more.append(" ".join(w))
    every = texts + more
    docs = table(spark, every)
    sets = [grams(t) for t in every]
    links = {i: {j for j in range(len(every)) if j != i and sets[i] and sets[j] and 10 * len(sets[i] & sets[j]) >= 8 * len(sets[i] | sets[j])} for i in range(len(every))}
    root = {}
    for i in range(len(every)):
        if i not in root:
            todo = [i]
            while todo:
                x = todo.pop()
                if x not in root:
                    root[x] = i
                    todo += links[x]
    got = {r.doc_id: r for r in near_join.near_join(docs).collect()}
    assert {i: (r.class_id, r.n_links) for i, r in got.items()} == {i: (root[i], len(links[i])) for i in range(len(every))}
    assert near_join.near_join(empty).count() == 0


def test_near_join_blocks_agree(spark, monkeypatch):
    every = []
    for i in range(30):
        w = words(60, 52)
        w[i] = "x"
        every.append(" ".join(w))
    chain = words(90, 53)
    for i in range(25):  # each like its neighbours only
        every.append(" ".join([*chain[3 * i :], *words(3 * i, 530 + i)]) if i < 8 else " ".join(words(50, 600 + i)))
    docs = table(spark, every)
    whole = sorted(map(tuple, near_join.near_join(docs).collect()))
    monkeypatch.setattr(near_join, "BLOCK_ROWS", 4)
    assert sorted(map(tuple, near_join.near_join(docs.repartition(3)).collect())) == whole


def test_near_join_links_of_repeated_ids_are_their_own(spark):
    a, b = words(80, 31), words(80, 32)
    near = lambda w: " ".join(["other", *w[1:]])
    rows = [(1, " ".join(a)), (1, " ".join(b)), (2, near(a)), (3, near(b)), (4, " ".join(words(80, 33))), (3, near(b))]
    got = Counter(tuple(r) for r in near_join.near_join(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert got == Counter({(1, 1, 1, 1): 2, (2, 1, 2, 1): 1, (3, 1, 3, 1): 2, (4, 4, 4, 0): 1})


def test_trie_links_join_what_shares_a_prefix(spark):
    rng = np.random.default_rng(8)
    labels = rng.integers(0, 3, (300, 2, near_join.DEPTH))
    packed = [[int(sum(int(v) << near_join.BITS * (near_join.DEPTH - 1 - i) for i, v in enumerate(tree))) for tree in row] for row in labels]
    classes = spark.createDataFrame(list(enumerate(packed)), "node long, labels array<long>").repartition(5)
    edges = near_join.trie_links(classes, 1).collect()
    for depth in range(1, near_join.DEPTH + 1):
        root = list(range(300))

        def find(x):
            while root[x] != x:
                x = root[x]
            return x

        for e in edges:
            if e.depth >= depth:
                assert (labels[e.a, :, :e.depth] == labels[e.b, :, :e.depth]).all(1).any()
                root[find(e.a)] = find(e.b)
        for tree in range(2):
            nodes = {}
            for i in range(300):
                nodes.setdefault(tuple(labels[i, tree, :depth]), set()).add(find(i))
            assert all(len(x) == 1 for x in nodes.values())


def test_near_join_repeated_and_null_ids(docs):
    rows = near_join.near_join(docs).collect()
    assert len(rows) == docs.count()
    assert all(r.class_id is None and r.n_links == 0 for r in rows if r.doc_id is None)
    kept = near_join.distinct_documents(docs)
    ids = [r.doc_id for r in kept.collect() if r.doc_id is not None]
    assert kept.columns == docs.columns and len(ids) == len(set(ids)) and {0, 3, 4, 5, 6, 7}.issubset(ids) and not {1, 2, 8} & set(ids)


def test_rows_of_one_id_go_only_as_near_copies(spark):
    a, b, c = (" ".join(words(80, 800 + i)) for i in range(3))
    near = " ".join(["other", *a.split()[1:]])
    rows = [(3, a), (7, b), (7, near), (7, b), (7, b + " "), (9, b), (7, c), (5, c), (7, None), (1, near), (None, a)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    want = Counter([(1, near), (7, b), (5, c), (7, None), (None, a)])
    for parts in (1, 5):
        got = Counter((r.doc_id, r.text and r.text.strip()) for r in near_join.distinct_documents(docs.repartition(parts)).collect())
        assert got == want


def test_prefix_is_shortened_to_the_recall():
    d = near_join.prefix_length(0.8, 0.9995)
    assert near_join.recall(0.8, d, 20) >= 0.9995 > near_join.recall(0.8, d + 1, 20)


def test_prefix_is_shortened_while_a_level_finds_new_links(spark, monkeypatch):
    pairs = []
    for i in range(120):  # similarity of about 0.84: few trees miss them with long prefixes
        w = words(100, 700 + i)
        pairs += [" ".join(w), " ".join([*w[:30], "other", *w[31:70], "other", *w[71:]])]
    same = [" ".join([*words(60, 900), f"end{i}"]) for i in range(2)]
    real, seen = near_join._verified, []

    def watched(docs, classes, part, depth, *rest):
        seen.append((depth, part.select("root").distinct().count()))
        return real(docs, classes, part, depth, *rest)

    monkeypatch.setattr(near_join, "_verified", watched)
    docs = table(spark, pairs + same)
    rows = near_join.near_join(docs, trees=4, target=0.9).collect()
    assert sum(r.n_links for r in rows) >= 0.9 * (len(pairs) + 2)
    assert [d for d, _ in seen][:4] == [6, 5, 4, 3] and near_join.prefix_length(0.8, 0.9, 4) == 3
    assert all(n > 0 for _, n in seen[:3]) and sum(n for _, n in seen) < 2 * len(pairs)
    with pytest.raises(ValueError):
        near_join.near_join(docs, threshold=0.2)


# -- 3 pieces -----------------------------------------------------------------------


@pytest.fixture(scope="module")
def vocabulary():
    return piece_sampling.Vocabulary()


def test_pieces_are_lossless_and_reproducible(docs, empty, vocabulary):
    out = piece_sampling.encode(docs, vocabulary=vocabulary)
    rows = out.collect()
    assert len(rows) == docs.count() and all(r.lossless for r in rows)
    again = {(r.doc_id, r.text): r.ids_sha256 for r in piece_sampling.encode(docs.repartition(5), vocabulary=vocabulary).collect()}
    assert all(again[r.doc_id, r.text] == r.ids_sha256 for r in rows)
    back = piece_sampling.decode(out, vocabulary=vocabulary)
    assert back.filter(~F.coalesce("text", F.lit("")).eqNullSafe(F.col("decoded"))).count() == 0
    assert piece_sampling.encode(empty).count() == 0


def test_pieces_are_drawn_with_their_probability(vocabulary):
    part = "▁there"

    def paths(at):
        if at == len(part):
            yield (), 0.0
            return
        for end in range(at + 1, len(part) + 1):
            if part[at:end] in vocabulary.ids:
                for rest, w in paths(end):
                    yield (vocabulary.ids[part[at:end]], *rest), w + vocabulary.weight[part[at:end]]

    all_paths = list(paths(0))
    total = sum(math.exp(w) for _, w in all_paths)
    n = 20_000
    ids, bounds = piece_sampling.Sampler(vocabulary).cut(["there"] * n, np.arange(n))
    seen = Counter(tuple(ids[a:b].tolist()) for a, b in zip(bounds[:-1], bounds[1:]))
    for path, w in all_paths:
        p = math.exp(w) / total
        assert abs(seen[path] / n - p) < 5 * math.sqrt(p * (1 - p) / n) + 1e-4


def plain_segmentation(part, vocabulary, salt):
    """Forward filtering position by position and backward draws, from the definition."""
    total, edges = [0.0], [[]]
    for end in range(1, len(part) + 1):
        into = []
        for a in range(max(0, end - vocabulary.longest), end):
            piece = part[a:end]
            if piece in vocabulary.ids:
                into.append((a, total[a] + vocabulary.weight[piece], vocabulary.ids[piece]))
        if part[end - 1] not in vocabulary.ids:
            into.append((end - 1, total[end - 1] + piece_sampling.BYTE_WEIGHT * len(part[end - 1].encode("utf-8", "surrogatepass")), piece_sampling.RAW + ord(part[end - 1])))
        into.sort(key=lambda x: -x[0])  # as the table has them: by length, raw last
        top = max(w for _, w, _ in into)
        total.append(top + math.log(sum(math.exp(w - top) for _, w, _ in into)))
        edges.append(into)
    at, out = len(part), []
    while at:
        u = ((int(piece_sampling.mix(np.array([salt + np.uint64(at)]))[0]) >> 36) + 0.5) / piece_sampling.GRID
        upto = 0.0
        for a, w, piece in edges[at]:
            upto += math.exp(w - total[at])
            if math.floor(min(upto, 1.0) * piece_sampling.GRID) / piece_sampling.GRID > u:
                break
        out.append(piece)
        at = a
    return out[::-1]


@pytest.mark.parametrize("part", ["there", "a" * 300, "intheendallwordsrunonwithoutanyspacebetweenthem" * 9, "日本語の文章" * 30, "x7Qz9" * 40, "Ab" * 20 + "é漢" * 30 + "a" * 140])
def test_long_parts_are_drawn_as_short_ones_are(vocabulary, monkeypatch, part):
    sampler = piece_sampling.Sampler(vocabulary)
    ids, bounds = sampler.cut([part] * 3, np.array([5, 6, 7]))
    for i, key in enumerate((5, 6, 7)):
        salt = piece_sampling.mix(piece_sampling.mix(np.array([key], np.uint64) ^ sampler.seed))
        want = plain_segmentation("▁" + part, vocabulary, salt[0])
        flat, _ = sampler.bytes_of(np.array(want, np.int32), np.array([0, len(want)]))
        assert ids[bounds[i] : bounds[i + 1]].tolist() == flat.tolist()
    for split, long_ in ((32, 5), (10**9, 10**9), (0, 8), (10**9, 3)):  # whichever way it is cut
        monkeypatch.setattr(piece_sampling, "SPLIT", split)
        monkeypatch.setattr(piece_sampling, "LONG", long_)
        again, _ = piece_sampling.Sampler(vocabulary).cut(["some other text", *[part] * 3], np.array([1, 5, 6, 7]))
        assert again[-len(ids) :].tolist() == ids.tolist()


def test_texts_without_spaces_take_linear_time(vocabulary):
    import time

    rng = np.random.default_rng(12)
    for text in ("".join(chr(x) for x in rng.integers(0x4E00, 0x6000, 80_000)), "a" * 80_000, "".join(chr(x) for x in rng.integers(97, 123, 80_000))):
        sampler = piece_sampling.Sampler(vocabulary)
        began = time.process_time()
        ids, _ = sampler.cut([text], np.array([1]))
        took = time.process_time() - began
        assert piece_sampling.decode_ids(ids.tolist(), vocabulary.raw) == text and took < 2


def test_overflow_keeps_the_draws(vocabulary, monkeypatch):
    rng = np.random.default_rng(13)
    texts = ["".join(chr(x) for x in rng.integers(97, 107, int(rng.integers(1, 90)))) + " and the same again" for _ in range(400)]
    keys = np.arange(400)
    ids, bounds = piece_sampling.Sampler(vocabulary).cut(texts, keys)
    monkeypatch.setattr(piece_sampling, "MEMORY", 60)
    sampler = piece_sampling.Sampler(vocabulary)
    for lo in range(0, 400, 20):
        some, _ = sampler.cut(texts[lo : lo + 20], keys[lo : lo + 20])
        assert some.tolist() == ids[bounds[lo] : bounds[lo + 20]].tolist()


def test_pieces_depend_on_the_key_only(vocabulary):
    s = piece_sampling.Sampler(vocabulary)
    a, b = s.cut(["some words here and there"] * 3, np.array([7, 8, 7]))
    cut = [a[x:y].tolist() for x, y in zip(b[:-1], b[1:])]
    assert cut[0] == cut[2]


# -- 4 language ---------------------------------------------------------------------


def test_language_held_out_accuracy(spark):
    docs = parquet(spark, "/root/testdata/sf0.01", "documents")
    out = language_id.identify(docs.select("doc_id", "text"), language_id.train(docs)).join(docs.select("doc_id", "lang"), "doc_id").toPandas()
    held = out[out.held_out]
    assert (held.lang == held.lang_pred).mean() > 0.98
    assert out.score.between(0, 1).all()
    assert (held.held_out == [zlib.crc32(str(d).encode()) % 5 == 0 for d in held.doc_id]).all()


def test_language_cases(docs, empty):
    model = language_id.train(docs)
    rows = {(r.doc_id, r.lang_pred): r for r in language_id.identify(docs, model).collect()}
    assert ("und" in {p for d, p in rows if d == 4}) and ("und" in {p for d, p in rows if d == 13})
    marks = docs.limit(1).withColumn("text", F.lit("\u0301\u0301 12"))
    assert [(r.lang_pred, r.score) for r in language_id.identify(marks, model).collect()] == [("und", 0.0)]
    assert language_id.identify(empty, language_id.train(empty)).count() == 0
    none = language_id.train(docs.withColumn("lang", F.lit(None).cast("string")))
    assert {r.lang_pred for r in language_id.identify(docs, none).collect()} == {"und"}
    assert language_id.accepted(docs, model).columns == docs.columns


def test_language_sample_is_shared_again(spark):
    skewed = {"en": 5000, "de": 3000} | {f"x{i}": 1 for i in range(396)}
    got = language_id.shares(skewed, 4000)
    assert got["en"] == got["de"] == 1802 and all(got[f"x{i}"] == 1 for i in range(396))
    assert language_id.shares({"a": 9000, "b": 9000}, 4) == {"a": 10, "b": 10}
    rows = [(i, f"word{i} text", f"tag{i % 30}") for i in range(300)]
    langs, _ = language_id.train(spark.createDataFrame(rows, "doc_id long, text string, lang string"), 20)
    assert len(langs) == 30


def test_mixture_finds_the_proportions():
    like = np.log(np.array([[0.9, 0.05, 0.05], [0.05, 0.9, 0.05]]))
    share, _ = language_id.infer(like, np.array([300.0, 100.0]))
    assert abs(share[0] - 0.76) < 0.03 and share[2] == 0
    share, _ = language_id.infer(like, np.array([300.0, 0.5]))
    assert share.tolist() == [1, 0, 0]


def plain_runs(text):
    out, now = [], ""
    for c in text.lower():
        kind = unicodedata.category(c)[0]
        if kind == "L" or (kind == "M" and now):
            now += c
            if len(now) == 24:
                out, now = [*out, now], ""
        elif now:
            out, now = [*out, now], ""
    return [*out, now] if now else out


def plain_mixture(counts, like, penalty):
    """Shares by expectation-maximisation in plain loops; languages leave while the penalised likelihood does not fall."""

    def em(langs, start):
        share, total, last = dict(start), sum(counts), -math.inf
        for _ in range(language_id.STEPS):
            mixed = [sum(share[j] * row[j] for j in langs) for row in like]
            fit = sum(c * math.log(m) for c, m in zip(counts, mixed))
            share = {j: share[j] * sum(c * row[j] / m for c, row, m in zip(counts, like, mixed)) / total for j in langs}
            if fit - last < 1e-4 * total:
                break
            last = fit
        return share, sum(c * math.log(sum(share[j] * row[j] for j in langs)) for c, row in zip(counts, like))

    langs = list(range(len(like[0])))
    alone = [sum(c * math.log(row[j]) for c, row in zip(counts, like)) for j in langs]
    share, fit = em(langs, dict.fromkeys(langs, 1 / len(langs)))
    while len(langs) > 1:
        out = min(langs, key=lambda j: share[j])
        fewer = [j for j in langs if j != out]
        if len(fewer) == 1:
            best = max(range(len(alone)), key=lambda j: alone[j])
            fewer, less, less_fit = [best], {best: 1.0}, alone[best]
        else:
            whole = sum(share[j] + 1e-9 for j in fewer)
            less, less_fit = em(fewer, {j: (share[j] + 1e-9) / whole for j in fewer})
        if less_fit + penalty * math.log(sum(counts) + 1) < fit:
            break
        langs, share, fit = fewer, less, less_fit
    return share


def test_language_equals_a_plain_version(spark):
    words_of = {"aa": ["haus", "garten", "fenster", "wasser"], "bb": ["house", "garden", "window", "water"], "cc": ["maison", "jardin", "fenêtre", "l'eau"]}
    rng = np.random.default_rng(17)
    rows = []
    for i in range(240):
        lang = ["aa", "bb", "cc"][i % 3]
        other = ["aa", "bb", "cc"][(i + 1) % 3]
        text = " ".join(rng.choice(words_of[lang], 14)) + (" " + " ".join(rng.choice(words_of[other], 20)) if i % 4 == 0 else "")
        rows.append((i, text + " 12 x\u0301" + "y" * (i % 30), lang if i % 4 else None))
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    got = {r.doc_id: r for r in language_id.identify(docs, language_id.train(docs)).collect()}
    grams = lambda run: [f"\x02{run}\x03"[a : a + n] for n in (1, 2, 3) for a in range(len(run) + 3 - n)]
    counts = {x: Counter() for x in words_of}
    for i, text, lang in rows:
        if lang and zlib.crc32(str(i).encode()) % 5:
            for run in plain_runs(text):
                counts[lang].update(grams(run))
    log = {}
    for x, c in counts.items():  # smoothed over the buckets of the hashed table
        total = sum(c.values()) + 0.5 * language_id.BUCKETS
        log[x] = lambda g, c=c, total=total: math.log((c[g] + 0.5) / total)
    agree = 0
    for i, text, _ in rows:
        runs = Counter(plain_runs(text))
        logs = [[sum(log[x](g) for g in grams(run)) for x in sorted(log)] for run in runs]
        like = [[math.exp(v - max(row)) + 1e-12 for v in row] for row in logs]
        share = plain_mixture(list(runs.values()), like, language_id.PENALTY)
        agree += {sorted(log)[j] for j in share} == set(got[i].languages) and all(abs(share[j] - s) < 0.02 for j, s in zip(sorted(share), got[i].shares))
    assert agree >= 0.97 * len(rows)  # n-grams that share a bucket differ from the plain counts
    assert sum(len(r.languages) > 1 for r in got.values()) > 30


# -- 5 shards -----------------------------------------------------------------------


def test_shards_are_even_and_keep_groups(spark, docs, empty):
    many = table(spark, [f"text {i % 150}" for i in range(300)] + ["hot"] * 170 + [f"single {i}" for i in range(511)])
    rows = sharding.shards(many).toPandas()
    assert len(rows) == 981
    sizes = rows.groupby("shard").slot.agg(["size", "max", "nunique"])
    assert len(sizes) == 40 and sizes["size"].max() - sizes["size"].min() <= 1
    assert (sizes["max"] + 1 == sizes["size"]).all() and (sizes["nunique"] == sizes["size"]).all()
    groups = rows[rows.doc_id < 300].groupby("text_crc32").shard.nunique()
    assert (groups == 1).mean() > 0.9
    assert rows[(rows.doc_id >= 300) & (rows.doc_id < 470)].shard.nunique() < 40
    odd = sharding.shards(docs).toPandas()
    assert len(odd) == docs.count() and (odd.groupby("shard").size() == 1).all()
    assert sharding.shards(empty).count() == 0


def plain_cut(rows):
    by = Counter(zip(rows.text_crc32, rows.shard))
    whole = Counter(rows.text_crc32)
    pairs = lambda n: n * (n - 1) // 2
    return sum(map(pairs, whole.values())) - sum(map(pairs, by.values())), sum(map(pairs, whole.values()))


@pytest.mark.parametrize("linked, copies, cut", [(0.9, 2, 0), (0.9, 10, 0), (1.0, 2, 0), (1.0, 10, 0)])
def test_shards_keep_groups_where_most_rows_are_linked(spark, linked, copies, cut):
    n = 4000
    texts = [f"group {i // copies}" if i < n * linked else f"single {i}" for i in range(n)]
    out = sharding.shards(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"))
    rows = out.toPandas()
    assert len(set(rows.doc_id)) == n and (rows.groupby("shard").size() == n // 40).all()
    assert plain_cut(rows) == (cut, n * linked * (copies - 1) / 2)
    assert sharding.cut_edges(out, ["text_crc32"]).first()["cut"] == cut


def test_shards_split_only_what_no_shard_can_hold(spark):
    sizes = [700, 100, 95, 95, 60, 60, 60, 40, 40, 40] + [7] * 200 + [3] * 230 + [2] * 310
    texts = [f"group {g}" for g, m in enumerate(sizes) for _ in range(m)]
    n = len(texts)
    rows = sharding.shards(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).toPandas()
    assert len(set(rows.doc_id)) == n and set(rows.groupby("shard").size()) <= {n // 40, n // 40 + 1}
    spread = rows.assign(text=[texts[i] for i in rows.doc_id]).groupby("text").shard.nunique()
    split = spread[spread > 1]
    assert n == 4000 and dict(split) == {"group 0": 7}


def test_propagation_gathers_linked_nodes_in_even_shards(spark):
    rng = np.random.default_rng(14)
    group = rng.permutation(np.repeat(np.arange(60), 10))
    links = [(int(a), int(b)) for g in range(60) for m in [np.flatnonzero(group == g)] for a in m for b in rng.choice(m, 4)]
    links += [(int(a), int(b)) for a, b in rng.integers(0, 600, (150, 2))] + [(5, 5), (700, 3)]
    nodes = spark.range(600).withColumnRenamed("id", "node")
    edges = spark.createDataFrame(links, "a long, b long")
    out = {r.node: r.shard for r in sharding.propagate(nodes, edges, 6).collect()}
    own = {frozenset(e) for e in links if len(set(e)) == 2 and max(e) < 600}
    cut = sum(len({out[x] for x in e}) > 1 for e in own)
    assert len(out) == 600 and set(Counter(out.values()).values()) == {100}
    assert cut < 0.45 * len(own)  # about 5/6 of the links are cut at the start
    assert sharding.propagate(nodes.limit(0), edges, 6).count() == 0


def test_shard_plan_splits_no_more_groups_than_shards():
    rng = np.random.default_rng(6)
    for _ in range(30):
        classes = {(int(c), int(h)): int(g) for c, h, g in zip(rng.integers(2, 60, 40), rng.integers(0, 8, 40), rng.integers(1, 9, 40))}
        total = sum(c * g for (c, _), g in classes.items()) + int(rng.integers(0, 50))
        capacity = {s: total // 8 + (s < total % 8) for s in range(8)}
        out = sharding.plan(classes, capacity)
        used = Counter()
        for (copies, home), labels in out.whole.items():
            assert sum(m for _, m in labels) == classes[copies, home]
            for label, m in labels:
                for shard, places in [(label, m * copies)] if label >= 0 else out.split[-1 - label]:
                    used[shard] += places
        assert len(out.split) <= 8 and all(used[s] + out.room[s] == capacity[s] and out.room[s] >= 0 for s in capacity)


# -- 6 substrings -------------------------------------------------------------------


def plain_dedup(rows, k=50):
    """rows: (order, text); smaller orders keep what larger ones lose."""
    low = {}
    split = [(o, WORD.findall(t or "")) for o, t in rows]
    for o, w in split:
        for i in range(len(w) - k + 1):
            key = tuple(w[i : i + k])
            low[key] = min(low.get(key, o), o)
    out = []
    for o, w in split:
        gone = set()
        for i in range(len(w) - k + 1):
            if low[tuple(w[i : i + k])] < o:
                gone.update(range(i, i + k))
        kept = " ".join(x for i, x in enumerate(w) if i not in gone)
        out.append((len(w), len(gone), hashlib.sha256(kept.encode()).hexdigest()))
    return Counter(out)


def test_substring_dedup_equals_plain(spark, docs, empty):
    got = Counter((r.n_words, r.n_removed, bytes(r.sha).hex()) for r in substring_dedup.dedup(docs).collect())
    rows = [(r.doc_id if r.doc_id is not None else 1 << 62, r.text) for r in docs.collect()]
    assert got == plain_dedup(rows)
    assert substring_dedup.dedup(empty).count() == 0


def test_substring_dedup_random(spark):
    rng = np.random.default_rng(5)
    passages = [words(int(n), 100 + i) for i, n in enumerate(rng.integers(30, 140, 12))]
    texts = []
    for i in range(60):
        w = []
        for _ in range(int(rng.integers(1, 5))):
            w += passages[int(rng.integers(12))] if rng.random() < 0.6 else words(int(rng.integers(1, 80)), 1000 + i)
        texts.append(" ".join(w))
    texts += ["la " * 300, "la " * 120, " ".join(passages[0] * 3)]
    docs = table(spark, texts)
    got = Counter((r.n_words, r.n_removed, bytes(r.sha).hex()) for r in substring_dedup.dedup(docs).collect())
    assert got == plain_dedup(list(enumerate(texts)))
    cut = {r.doc_id: r for r in substring_dedup.deduped_text(docs).collect()}
    assert Counter(hashlib.sha256(" ".join(WORD.findall(r.text)).encode()).hexdigest() for r in cut.values()) == Counter(x[2] for x in got.elements())
    longest = {r.doc_id: r.longest for r in substring_dedup.longest_repeats(docs).collect()}
    assert longest == plain_longest(texts) and {0, 50, 100} <= set(longest.values())


def plain_longest(texts, k=50):
    split, out = [WORD.findall(t or "") for t in texts], dict.fromkeys(range(len(texts)), 0)
    while k <= max(map(len, split)):
        has = {}
        for i, w in enumerate(split):
            for a in range(len(w) - k + 1):
                has.setdefault(tuple(w[a : a + k]), set()).add(i)
        for ids in has.values():
            if len(ids) > 1:
                out |= dict.fromkeys(ids, k)
        k *= 2
    return out


def test_doubling_reads_survivors_only(spark, monkeypatch):
    base, other = words(400, 61), words(130, 62)
    texts = [" ".join(base), " ".join([*words(7, 63), *base[:230]]), " ".join(other), " ".join([*other[:120], "end"]), " ".join(words(300, 64))]
    docs, seen, real = table(spark, texts), [], substring_dedup.doubled

    def watched(survivors, k):
        seen.append((k, {(r.ord, r.at) for r in survivors.collect()}))
        return real(survivors, k)

    monkeypatch.setattr(substring_dedup, "doubled", watched)
    longest = {r.doc_id: r.longest for r in substring_dedup.longest_repeats(docs).collect()}
    assert longest == {0: 200, 1: 200, 2: 100, 3: 100, 4: 0}
    assert [k for k, _ in seen] == [50, 100, 200]
    for k, rows in seen:  # exactly the windows of k words that two documents have
        assert rows == {(0, a) for a in range(230 - k + 1)} | {(1, a + 7) for a in range(230 - k + 1)} | {(d, a) for d in (2, 3) for a in range(120 - k + 1)}


@pytest.mark.parametrize("hot", [False, True])
def test_substring_dedup_with_hot_windows(spark, monkeypatch, hot):
    if hot:  # all joins by key, the hot keys apart
        monkeypatch.setattr(substring_dedup.maybe_broadcast.__globals__["F"], "broadcast", lambda df: df)
        monkeypatch.setitem(substring_dedup.maybe_broadcast.__globals__, "BROADCAST_BYTES", 100)
    common_part = words(60, 71)
    texts = [" ".join([*words(20 + i, 200 + i), *common_part, *words(9, 300 + i)]) for i in range(120)] + [" ".join(common_part)] * 30
    docs = table(spark, texts)
    got = Counter((r.n_words, r.n_removed, bytes(r.sha).hex()) for r in substring_dedup.dedup(docs).collect())
    assert got == plain_dedup(list(enumerate(texts)))


# -- 7 toxicity ---------------------------------------------------------------------


def test_toxicity_held_out_accuracy(spark):
    docs, labels = (parquet(spark, "/root/testdata/sf0.1", n) for n in ("documents", "labels"))
    out = toxicity.score(docs, toxicity.train(docs, labels)).join(labels, "doc_id").toPandas()
    held = out[out.held_out]
    assert (held.predicted == held.toxic).mean() > 0.95
    assert held[held.toxic == 0].predicted.mean() < 0.01


def test_toxicity_cases(spark, docs, empty):
    labels = spark.createDataFrame([(i, 1, i % 2) for i in range(12)] + [(None, 1, 1), (99, 0, None)], "doc_id long, quality int, toxic int")
    model = toxicity.train(docs, labels)
    rows = toxicity.score(docs, model).collect()
    assert len(rows) == docs.count() and all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.5) for r in rows)
    assert toxicity.score(empty, toxicity.train(empty, labels.limit(0))).count() == 0
    one_kind = toxicity.train(docs, labels.filter("toxic = 0"))
    assert all(r.score < 0.5 for r in toxicity.score(docs, one_kind).collect())


def test_toxicity_equals_a_plain_fit(spark, monkeypatch):
    rng = np.random.default_rng(21)
    texts = [" ".join(f"w{x}" for x in rng.integers(0, 25, 12)) + (" bad" * int(rng.integers(0, 2)) if i % 3 == 0 else "") for i in range(60)]
    y = np.array([1.0 if "bad" in t or i % 7 == 0 else 0.0 for i, t in enumerate(texts)])
    grams = [{f"_{w}_"[a : a + n] + f"/{n}" for w in re.findall(r"\w+", t.lower()) for n in toxicity.LENGTHS for a in range(len(w) + 2 - n + 1)} for t in texts]
    count = Counter(g for x in grams for g in x)
    names = sorted(g for g in count if count[g] >= 3)
    x = np.array([[g in own for g in names] for own in grams], float)
    tox, oth = x.T @ y + 1, x.T @ (1 - y) + 1
    ratio = np.log(tox / tox.sum()) - np.log(oth / oth.sum())
    power, w, b = toxicity.L2 / len(names) ** 0.5, np.zeros(len(names)), 0.0
    for _ in range(60000):  # plain descent on the same penalised likelihood
        p = 1 / (1 + np.exp(-(x * ratio @ w + b)))
        w -= 0.3 * (ratio * (x.T @ (p - y)) / len(y) + power * w)
        b -= 0.3 * (p - y).mean()
    prior = 0.2
    want = 1 / (1 + np.exp(-(x * ratio @ w + b + np.log(prior / (1 - prior)) - np.log(y.mean() / (1 - y.mean())))))
    take = toxicity.Extractor()
    ids = [take(t) for t in texts]
    assert [len(i) for i in ids] == [len(x) for x in grams]
    for block in (1 << 19, 50):
        monkeypatch.setattr(toxicity, "BLOCK", block)
        weights, intercept = toxicity.fit(np.concatenate(ids), np.concatenate(([0], np.cumsum([len(i) for i in ids]))), y, prior)
        got = 1 / (1 + np.exp(-(np.array([weights[i].sum() for i in ids]) + intercept)))
        assert np.abs(got - want).max() < 0.01


def test_toxicity_sample_is_bounded_in_features(spark):
    assert toxicity.within([(5, 1, 10), (2, 2, 10), (9, 3, 1)], 20) == [2, 1]
    docs = spark.createDataFrame([(i, f"word{i} text number{i}") for i in range(50)], "doc_id long, text string")
    labels = spark.createDataFrame([(i, 1, i % 2) for i in range(50)] + [(3, 1, 0)], "doc_id long, quality int, toxic int")
    few, again = (toxicity.train(d, labels, most=150) for d in (docs, docs.repartition(7)))
    whole = toxicity.train(docs, labels)
    assert (few.weights == again.weights).all() and (few.weights != whole.weights).any()


# -- 8 mixing -----------------------------------------------------------------------


def test_mixing_hits_targets(spark, docs, empty):
    rows = mixing.mix(docs).toPandas()
    assert len(rows) == docs.count() and (rows.taken <= 3 * rows["size"]).all()
    assert mixing.mix(empty).count() == 0
    real = parquet(spark, "/root/testdata/sf0.1", "documents")
    first = mixing.mix(real).toPandas()
    per = first.groupby("source").agg(size=("source_size", "first"), target=("target", "first"), taken=("taken", "sum"))
    assert abs(per.target.sum() - first["size"].sum()) < 1 and (per.target <= 3 * per["size"] + 1e-6).all()
    assert (abs(per.taken / per.target - 1) < 0.01).all()
    again = mixing.mix(real.repartition(7)).toPandas()
    assert dict(zip(first.doc_id, first.taken)) == dict(zip(again.doc_id, again.taken))
    out = mixing.mixed(docs)
    assert out.columns == docs.columns and out.count() == rows.copies.sum()


def test_mixing_takes_larger_documents_more_often(spark):
    rng = np.random.default_rng(9)
    sizes = rng.integers(20, 91, 6000)
    rows = [(i, " ".join(["w"] * int(n)), "b") for i, n in enumerate(sizes)] + [(6000 + i, " ".join(["w"] * 90), "a") for i in range(1000)]
    out = mixing.mix(spark.createDataFrame(rows, "doc_id long, text string, source string")).toPandas()
    mine = out[out.source == "b"]
    assert abs(mine.taken.sum() / mine.target.iloc[0] - 1) < 0.001
    extra = mine.copies - mine.copies.min()
    wanted = (mine.target.iloc[0] - mine.copies.min() * mine["size"].sum()) / (mine["size"] ** 2).sum()
    for lo, hi in ((20, 30), (30, 45), (45, 60), (60, 75), (75, 91)):  # shares of picks are in proportion to size
        here = (mine["size"] >= lo) & (mine["size"] < hi)
        want = min(1, wanted * mine["size"][here].mean())
        assert abs(extra[here].mean() - want) < 4 * math.sqrt(want / here.sum()) + 0.02


def test_pareto_ratio_decides_not_the_random_number_alone(spark):
    units = spark.createDataFrame([("s", 1, 0.5, 0.9), ("s", 2, 0.3, 0.1), ("s", 3, 0.6, 0.8), ("s", 4, 0.1, 0.05)], "skey string, doc_id long, u double, inclusion double")
    units = units.withColumn("ratio", mixing.pareto_ratio(F.col("u"), F.col("inclusion"))).withColumn("n", F.lit(2))
    picked = mixing.pareto_select(units, ["skey"], "ratio", "n", ["doc_id"]).filter("picked").collect()
    assert {r.doc_id for r in picked} == {1, 3}  # not 4 and 2, whose random numbers are smallest


def test_targets_of_many_sources(spark, monkeypatch):
    rows = [(i, " ".join(["w"] * (1 + i * 7 % 23)), f"s{i % 50:02d}" if i % 50 else None) for i in range(400)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    want = {r.doc_id: (r.target, r.taken) for r in mixing.mix(docs).collect()}
    monkeypatch.setattr(mixing, "ONE_TASK", 3)
    assert {r.doc_id: (r.target, r.taken) for r in mixing.mix(docs).collect()} == want


def test_targets_equal_repeated_resharing(spark):
    rng = np.random.default_rng(3)
    sizes = {f"s{i:02d}": int(x) for i, x in enumerate(np.exp(rng.normal(5, 2, 25)))}
    rows = [(i, " ".join(["w"] * n), s) for i, (s, n) in enumerate(sizes.items())]
    got = {r.source: r.target for r in mixing.mix(spark.createDataFrame(rows, "doc_id long, text string, source string")).collect()}
    w = {s: (5, 2, 1)[i % 3] for i, s in enumerate(sorted(sizes))}
    total, fixed = sum(sizes.values()), {}
    while True:
        free = [s for s in sizes if s not in fixed]
        left = total - sum(fixed.values())
        share = {s: left * w[s] / sum(w[x] for x in free) for s in free}
        over = {s: 3.0 * sizes[s] for s in free if share[s] > 3 * sizes[s]}
        if not over:
            break
        fixed |= over
    assert all(math.isclose(got[s], fixed.get(s, share.get(s)), rel_tol=1e-9) for s in sizes)


# -- 9 lines ------------------------------------------------------------------------


def test_line_quality_base_measures(spark, docs, empty):
    model = line_quality.fit([])
    for r in line_quality.judge(docs, model).join(docs.select("doc_id", "text").dropDuplicates(["doc_id"]), "doc_id").collect():
        t = r.text or ""
        w, seen, dup = WORD.findall(t), set(), 0
        for line in t.split("\n"):
            if WORD.search(line):
                dup += line in seen
                seen.add(line)
        g = [tuple(w[i : i + 5]) for i in range(len(w) - 4)]
        c = Counter(g)
        covered = {j for i, x in enumerate(g) if c[x] > 1 for j in range(i, i + 5)}
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), dup, len(covered))
        assert r.base_failed == (len(w) < 10 or 100 * len(covered) > 20 * len(w))
        assert not (r.base_failed and r.kept)
    assert line_quality.judge(empty, model).count() == 0


def test_viterbi_equals_enumeration():
    rng = np.random.default_rng(1)
    for _ in range(50):
        n = int(rng.integers(1, 8))
        state, step = rng.normal(size=n), rng.normal(size=(2, 2))
        score = lambda y: sum(state[i] * y[i] for i in range(n)) + sum(step[y[i - 1], y[i]] for i in range(1, n))
        best = max(score([x >> i & 1 for i in range(n)]) for x in range(1 << n))
        assert math.isclose(score(line_quality.viterbi(state, step).astype(int).tolist()), best)


def test_field_slope_is_the_difference_quotient():
    rng = np.random.default_rng(2)
    x, y = rng.normal(size=(5, 6, 3)), rng.integers(0, 2, (5, 6))
    mask = np.arange(6)[None, :] < np.array([6, 1, 3, 6, 2])[:, None]
    f, theta = line_quality.sequence_loss(x, y, mask), rng.normal(size=7)
    _, slope = f(theta)
    for i in range(7):
        d = np.eye(7)[i] * 1e-6
        assert abs((f(theta + d)[0] - f(theta - d)[0]) / 2e-6 - slope[i]) < 1e-5


def test_line_quality_learns_from_all_lines():
    text = "\n".join([f"A plain sentence of some words, number {i}." for i in range(70)] + ["HOME | LOGIN | MENU"] * 90)
    batch = pa.RecordBatch.from_arrays([pa.array([0], pa.int32()), pa.array([text])], names=["quality", "text"])
    (out,) = line_quality._line_rows([batch])
    assert len(out.column("x")[0]) == 160 * len(line_quality.FEATURES)


def test_field_in_parts_is_the_field_of_all():
    rng = np.random.default_rng(4)
    x, y = rng.normal(size=(6, 9, 3)), rng.integers(0, 2, (6, 9))
    mask = np.arange(9)[None, :] < np.array([9, 8, 3, 2, 1, 3])[:, None]
    theta = rng.normal(size=7)
    whole, slope = line_quality.sequence_loss(x, y, mask)(theta)
    got, got_slope = line_quality.summed_loss([(x[:2], y[:2], mask[:2]), (x[2:, :3], y[2:, :3], mask[2:, :3])])(theta)
    assert math.isclose(got, whole) and np.allclose(got_slope, slope)


def test_line_quality_separates_labels(spark):
    docs, labels = (parquet(spark, "/root/testdata/sf0.1", n) for n in ("documents", "labels"))
    out = line_quality.judge(docs, line_quality.train(docs, labels)).join(labels, "doc_id").toPandas()
    good, bad = out[out.quality == 1], out[out.quality == 0]
    assert good.kept.mean() > 0.95 and bad.kept.mean() < 0.2


# -- 10 URLs ------------------------------------------------------------------------

URLS = ["http://a.Example.com/en/7?x", "https://example.com/en/8", "http://com/en/", "http://xcom/en/", "http://my.de.net/de/8", "https://www.example.net/de/81#t", "ftp://x.org/es/?q", "no scheme", None, "", "http://", "http://a.org", "http://b.net/x?utm_source=feed", "http://ads.shop.xyz/", "http://u.xyz/login", "http://e.com:80/en/", "http://q.xyz/a://b/en/", "http://x.xyz/CASINO", "http://x.xyz/casino/"]


LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def plain_verdict(url, path_rules, others):
    """(host, path, rule, verdict) from every rule on the URL; `others` as (name, Python pattern)."""
    m = re.match(r"(?s).*?://([^/?#]*)([^?#]*)((?:\?[^#]*)?)", url or "")
    host, path, query = (m[1].translate(LOWER), m[2], m[3]) if m else ("", "", "")
    fits = [(len(h + p), h + p, v) for h, p, v in path_rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
    if fits:
        return host, path, *max(fits)[1:]
    subject = (host + path + query).translate(LOWER)
    return host, path, None, "block" if any(re.search(p, subject) for _, p in others) else "allow"


def others_of(rules):
    return [(r[0], r[2].replace("\\z", "\\Z")) for r in rules if not r[5]]


def random_urls(n):
    rng = np.random.default_rng(11)
    hosts = ["a.example.com", "Xcasino.org", "shop.casino.net", "example.net", "ads1.b.org", "c.com", "CASINO.biz", "d.info"]
    parts = ["en", "7", "EN", "Xcasino", "casino", "wp-login", "Login", "tag", "tags", "x", "page", "cart", "de", "8x", "search", "calendar", "week", "shopping-cart"]
    out = ["http://a.com/Xcasino/", "http://a.info/xCASINO/", "http://a.info/CASINO"]
    for _ in range(n):
        path = "".join("/" + parts[i] for i in rng.integers(0, len(parts), int(rng.integers(0, 5))))
        query = ["", "?q=1", "?UTM_source=feed", "?a=b&print=1", "?xprint=1", "#f", "?PHPSESSID=ab1"][int(rng.integers(7))]
        out.append(["http://", "ftp://", ""][int(rng.integers(3)) if rng.random() < 0.2 else 0] + hosts[int(rng.integers(len(hosts)))] + path + query)
    return out


@pytest.mark.parametrize("most", [None, 1000])  # rules in a map, rules by joins
def test_url_rules_equal_every_rule_on_every_url(spark, monkeypatch, most):
    urls = URLS + random_urls(600)
    if most:
        monkeypatch.setattr(url_rules.common, "BROADCAST_BYTES", most)
    pages = spark.createDataFrame([(i, u, "h", "r") for i, u in enumerate(urls)], "page_id long, url string, host string, rule string")
    got = {r.page_id: r for r in url_rules.judge(spark, pages).collect()}
    others = others_of(url_rules.default_rules())
    for i, u in enumerate(urls):
        assert (got[i].host, got[i].path, got[i].rule, got[i].verdict) == plain_verdict(u, url_rules.PATH_RULES, others), u
    assert url_rules.judge(spark, pages.limit(0)).count() == 0


def test_url_rules_from_a_table_of_many(spark, monkeypatch):
    rules = [url_rules.path_rule(f"Host{i}.com", f"/P{i % 7}/x", "block") for i in range(300)] + [url_rules.path_rule("host5.com", "", "allow"), url_rules.wildcard_rule("w", "/a*b^")]
    urls = [f"http://s.host{i}.com/P{i % 7}/xyz" for i in range(0, 300, 3)] + ["http://host5.com", "http://host5.computer/", "http://z.org/A--B", "http://z.org/ab2", "http://host8.com/p1/x"]
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    path_rules = [(f"host{i}.com", f"/P{i % 7}/x", "block") for i in range(300)] + [("host5.com", "", "allow")]
    for most in (1 << 25, 2000):
        monkeypatch.setattr(url_rules.common, "BROADCAST_BYTES", most)
        got = {r.page_id: r for r in url_rules.judge(spark, pages, rules=spark.createDataFrame(rules, url_rules.RULE_SCHEMA)).collect()}
        for i, u in enumerate(urls):
            host, path, rule, verdict = plain_verdict(u, path_rules, others_of(rules))
            assert (got[i].host, got[i].path, (got[i].rule or "").lower() or None, got[i].verdict) == (host, path, rule and rule.lower(), verdict), u
    with pytest.raises(ValueError):
        url_rules.path_rule("a.com", "en", "block")


def test_wildcard_lines_have_sure_tokens_only():
    sure = {line: url_rules.wildcard_rule("n", line)[4] for line in ("^casino^", "casino", "/tag/*/page/", "/a*b^", "x=1^y", "/search?q=")}
    assert sure == {"^casino^": ["casino"], "casino": [], "/tag/*/page/": ["tag", "page"], "/a*b^": [], "x=1^y": ["1"], "/search?q=": ["search", "q"]}


def test_url_index_uses_the_rarest_token(spark):
    pages = spark.createDataFrame([(i, f"http://common.xyz/{i}") for i in range(9)] + [(10, "http://common.xyz/rare/")], "page_id long, url string")
    rules = spark.createDataFrame([url_rules.path_rule("common.xyz", "/rare/", "block"), ("free", "block", "q", 0, [], False)], url_rules.RULE_SCHEMA)
    urls = pages.withColumn("tokens", url_rules.url_tokens(F.col("url")))
    assert {r.rule: r.token for r in url_rules.rule_index(urls, rules, 2).collect()} == {"common.xyz/rare/": "rare", "free": ""}
