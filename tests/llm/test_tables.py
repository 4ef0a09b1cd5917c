"""Operators on tables: brute force, planted cases, and the cases that tables may hold."""

import random

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from stripeskip.llm import contamination, embeddings, language, licences, lines, neardup, pages, pii, quality, tokens
from stripeskip.llm.common import crc_part, shingles
from stripeskip.llm.groups import components
from stripeskip.llm.queries import ORACLES, QUERIES, tokenizer_file


def roots(n, pairs):
    up = list(range(n))

    def find(i):
        while up[i] != i:
            up[i] = up[up[i]]
            i = up[i]
        return i

    for a, b in pairs:
        x, y = find(a), find(b)
        if x != y:
            up[max(x, y)] = min(x, y)
    return [find(i) for i in range(n)]


def similar_pairs(texts, threshold=0.8):
    sets = [set(shingles(t).tolist()) for t in texts]
    return [(i, j) for j in range(len(sets)) for i in range(j) if sets[i] and sets[j] and len(sets[i] & sets[j]) >= threshold * len(sets[i] | sets[j])]


def edit_distance(a, b):
    d = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        before, d = d, [i]
        for j, y in enumerate(b, 1):
            d.append(min(before[j] + 1, d[-1] + 1, before[j - 1] + (x != y)))
    return d[-1]


def brute_lines(rows, edits=2, least=32):
    """Texts without repeated lines. ``rows``: (id, text) with ascending ids."""
    earlier, out = [], []
    for _, t in rows:
        kept = []
        for line in t.split("\n") if t is not None else ():
            near = lambda m, line=line: m == line or (min(len(m), len(line)) >= least and abs(len(m) - len(line)) <= edits and edit_distance(m, line) <= edits)
            if not line.strip() or not any(map(near, earlier)):
                kept.append(line)
            if line.strip():
                earlier.append(line)
        out.append(None if t is None else "\n".join(kept))
    return out


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_sql(spark, small, name):
    db = duckdb.connect()
    for t in ("documents", "benchmark", "embeddings"):
        db.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    got = QUERIES[name](spark, small)
    cursor = db.execute(ORACLES[name])
    names = [d[0] for d in cursor.description]
    assert sorted(names) == sorted(got.columns)
    assert sorted(map(repr, map(tuple, got.select(*names).collect()))) == sorted(map(repr, cursor.fetchall()))


def test_components(spark):
    rng = random.Random(7)
    pairs = [(i, i + 1) for i in range(0, 60)] + [(100, x) for x in range(101, 160)] + [(rng.randrange(200, 260), rng.randrange(200, 260)) for _ in range(40)]
    pairs = [(a, b) for a, b in pairs if a != b]
    want = roots(300, pairs)
    got = {r.a: r.component for r in components(spark.createDataFrame(pairs, "a long, b long")).collect()}
    assert got == {v: want[v] for p in pairs for v in p}
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


def planted_documents(seed=1):
    rng = random.Random(seed)
    words = ["".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 7))) for _ in range(400)]
    texts = [" ".join(rng.choice(words) for _ in range(rng.randint(1, 120))) for _ in range(120)]
    for _ in range(60):
        t = rng.choice(texts).split()
        for _ in range(rng.randint(0, 4)):
            t[rng.randrange(len(t))] = rng.choice(words)
        texts.append(" ".join(t))
    hot = " ".join(rng.choice(words) for _ in range(150))
    for i in range(90):  # a large group of near copies, more than a block with the block size below
        t = hot.split()
        t[i] = f"changed{i}"
        texts.append(" ".join(t))
    texts += [hot] * 40 + ["", " ", None, None]
    rng.shuffle(texts)
    return texts


def test_near_duplicates(spark, monkeypatch):
    monkeypatch.setattr(neardup, "BLOCK", 32)
    texts = planted_documents()
    got = {r.doc_id: r for r in neardup.near_duplicates(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), recall=0.9999).collect()}
    pairs = similar_pairs(texts)
    want, links = roots(len(texts), pairs), np.zeros(len(texts), int)
    for a, b in pairs:
        links[a] += 1
        links[b] += 1
    assert [(got[i].class_id, got[i].n_links, got[i].kept) for i in range(len(texts))] == [(want[i], links[i], want[i] == i) for i in range(len(texts))]


def test_near_vectors(spark, monkeypatch):
    monkeypatch.setattr(embeddings, "BLOCK", 64)
    rng = np.random.default_rng(3)
    base = rng.normal(size=(300, 32))
    near = base[rng.integers(0, 300, 200)] + rng.normal(size=(200, 32)) * 0.12
    hot = base[0] + rng.normal(size=(250, 32)) * 0.1
    x = np.concatenate([base, near, hot, base[:5] * 3.5, base[:5]]).astype(np.float32)
    x = x[rng.permutation(len(x))]
    rows = [(i, v.tolist()) for i, v in enumerate(x)]
    odd = [None, [], [0.0] * 32, [float("nan")] + [1.0] * 31, [float("inf")] + [1.0] * 31, [None] + [1.0] * 31, [1.0, 2.0], [1.0, 2.0]]
    rows += [(len(x) + i, v) for i, v in enumerate(odd)]
    got = {r.vec_id: r for r in embeddings.near_duplicates(spark.createDataFrame(rows, "vec_id long, embedding array<float>")).collect()}
    d = x.astype(float)
    d /= np.linalg.norm(d, axis=1)[:, None]
    close = d @ d.T >= 0.95
    want = roots(len(x), [(i, j) for i, j in zip(*np.nonzero(close), strict=True) if i < j])
    counts = close.sum(1) - 1
    mine = np.array([got[i].n_links for i in range(len(x))])
    assert (mine <= counts).all() and mine.sum() >= 0.99 * counts.sum()
    assert np.mean([got[i].component_id == want[i] for i in range(len(x))]) > 0.98
    n = len(x)
    assert [got[n + i].n_links for i in range(8)] == [0] * 6 + [1, 1] and got[n + 7].component_id == n + 6 and not got[n + 7].kept and got[n].kept


def test_planted_vectors_of_a_table(spark):
    """Vectors of the table with near copies planted at and above the threshold, and one large group of them, against all pairs."""
    table = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet")
    x = np.array([r.embedding for r in table.orderBy("vec_id").collect()], float)
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    rng = np.random.default_rng(4)
    side = rng.normal(size=(900, x.shape[1]))
    base = np.concatenate([x[:500], np.repeat(x[700:701], 400, 0)])
    side -= (side * base).sum(1, keepdims=True) * base
    side /= np.linalg.norm(side, axis=1, keepdims=True)
    cosine = np.concatenate([rng.uniform(0.9505, 0.97, 500), rng.uniform(0.99, 0.999, 400)])[:, None]
    every = np.concatenate([x, cosine * base + np.sqrt(1 - cosine**2) * side])
    want = (every @ every.T >= 0.95).sum(1) - 1
    # a clashing extra column changes nothing
    rows = spark.createDataFrame([(i, v.tolist(), -i) for i, v in enumerate(every)], "vec_id long, embedding array<double>, key long")
    got = {r.vec_id: r for r in embeddings.near_duplicates(rows).collect()}
    found = np.array([got[i].n_links for i in range(len(every))])
    assert (found <= want).all() and found.sum() >= 0.998 * want.sum() > 100_000
    assert len({got[i].component_id for i in [700, *range(len(x) + 500, len(every))]}) == 1


def test_items_with_clashing_columns(spark):
    docs = spark.createDataFrame([(1, "one two three four five six", "a"), (2, None, "b")], "doc_id long, text string, k string")
    items = spark.createDataFrame([(7, "two three four five six", 3, "x"), (7, "two three four five six", 4, "y")], "item_id long, text string, doc_id int, t string")
    got = contamination.find_items(docs, items)
    assert [(r.doc_id, r.item_id, r.containment) for r in got.collect()] == [(1, 7, 1.0)] * 2
    assert [r.k for r in contamination.drop_contaminated(docs, items).collect()] == ["b"]
    assert contamination.find_items(docs, items.where("false")).count() == 0


def test_many_dropped_lines(spark):
    """One document of 40,000 lines, all but a few of them repeated: its time goes with its lines."""
    text = "\n".join(["the very same line again and again, over and over"] * 40_000 + ["a last one that is quite different from the others"])
    got = lines.dedup_lines(spark.createDataFrame([(1, text), (1, "x\ny")], "doc_id long, text string")).orderBy("n_lines").collect()
    assert [(r.n_lines, r.n_dropped) for r in got] == [(2, 0), (40_001, 39_999)] and got[1].text.count("\n") == 1


def test_edit_distance(spark):
    rng, rows = random.Random(1), []
    for i in range(1500):
        a = "".join(rng.choice("abcé") for _ in range(rng.randint(0, 24)))
        b = list(a)
        for _ in range(rng.randint(0, 4)):
            kind, p = rng.random(), rng.randint(0, max(0, len(b) - 1))
            if kind < 0.33 or not b:
                b.insert(p, rng.choice("abcé"))
            elif kind < 0.66:
                b.pop(p)
            else:
                b[p] = rng.choice("abcé")
        rows.append((i, a, "".join(b)))
    pairs = spark.createDataFrame(rows, "i int, a string, b string").persist()
    for k in (1, 2, 3):
        assert {r.i for r in lines.near("a", "b", pairs, k).collect()} == {i for i, a, b in rows if edit_distance(a, b) <= k}


def test_line_dedup(spark):
    rng = random.Random(2)
    pieces = ["abcd", "efgh ij", "klmno", "pq rst", "uvw", "xyzé", "12 3", "45-6"]
    base = ["".join(rng.choice(pieces) for _ in range(rng.randint(3, 14))) for _ in range(40)]
    rows = []
    for i in range(120):
        own = []
        for _ in range(rng.randint(0, 5)):
            b = list(rng.choice(base))
            for _ in range(rng.choice([0, 0, 1, 2, 3])):
                p = rng.randrange(len(b))
                b[p : p + 1] = rng.choice([["z", b[p]], [], ["q"]])
            own.append(rng.choice(["", "".join(b), "".join(b)]))
        rows.append((i, "\n".join(own) if i % 17 else None))
    got = {r.doc_id: r for r in lines.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert [got[i].text for i, _ in rows] == brute_lines(rows)


# what tables may hold

ODD = "doc_id long, text string, lang string, source string, n_chars long, key string, at int, line string, score double, class_id long, gone string, size long"


def odd_documents(spark):
    long = " ".join(f"w{i % 977}" for i in range(60_000))
    rows = [(1, "the first text of all here and now", "en", "s"), (1, "the first text of all here and now", "en", "s"), (2, None, "en", "s"), (3, "", None, None), (None, "a text without an id is here", "en", "s"), (None, None, None, None), (4, long, "de", "s"), (5, long + " more", "de", "s"), (6, "12 34 \n\n", "fr", "s"), (7, "Der erste Text\nDer erste Text", "de", None), (7, "another text with the same id", "en", "s")]
    return spark.createDataFrame([(*r, 5, "k", 1, "line", 0.5, 9, "g", 3) for r in rows], ODD)


def operators(spark):
    """Each operator as a function of the documents alone."""
    items = spark.createDataFrame([(1, "the first text of all here and now"), (2, None), (None, "x"), (3, "")], "item_id long, text string")
    labels = spark.createDataFrame([(1, 1, 0), (4, 0, 0), (7, None, None), (None, 1, 1)], "doc_id long, quality int, toxic int")
    return {
        "near_duplicates": neardup.near_duplicates,
        "keep_one": neardup.keep_one,
        "language": lambda d: language.identify(d, language.train(d, crc_part("doc_id", 4) != 2)),
        "keep_identified": lambda d: language.keep_identified(d, language.train(d, F.lit(True)), 0.4),
        "pii": pii.find_personal_data,
        "mask": pii.mask_personal_data,
        "lines": lines.dedup_lines,
        "bpe": lambda d: tokens.encode_documents(d, tokenizer_file()),
        "quality": lambda d: quality.score(d, quality.train(d, labels, crc_part("doc_id", 5) != 0)),
        "contamination": lambda d: contamination.find_items(d, items),
        "drop_contaminated": lambda d: contamination.drop_contaminated(d, items),
        "licences": licences.scan_licences,
        "pages": lambda d: pages.extract(d, key="doc_id", page="text", keep=("source",)),
    }


SAME_ROWS = {"near_duplicates", "language", "pii", "mask", "lines", "bpe", "quality", "licences", "pages"}


@pytest.mark.parametrize("name", ["near_duplicates", "keep_one", "language", "keep_identified", "pii", "mask", "lines", "bpe", "quality", "contamination", "drop_contaminated", "licences", "pages"])
def test_odd_tables(spark, name):
    fn, d = operators(spark)[name], odd_documents(spark)
    got = fn(d).collect()
    if name in SAME_ROWS:
        assert sorted(str(r.doc_id) for r in got) == sorted(str(r.doc_id) for r in d.collect())
    empty = fn(d.where("false"))
    assert empty.count() == 0
    every_null = d.limit(2).select(*(F.lit(None).cast(f.dataType).alias(f.name) for f in d.schema))
    assert len(fn(every_null).collect()) == (2 if name in SAME_ROWS or name in ("keep_one", "drop_contaminated") else 0)


def test_defined_results(spark):
    d = odd_documents(spark)
    near = {(r.doc_id, r.class_id, r.n_links, r.kept) for r in neardup.near_duplicates(d).collect()}
    assert {(1, 1, 1, True), (2, 2, 0, True), (3, 3, 0, True), (None, None, 0, True), (4, 4, 1, True), (5, 4, 1, False)} <= near
    named = {r.doc_id: (r.lang_pred, r.score) for r in operators(spark)["language"](d).collect()}
    assert named[2] == named[3] == named[6] == ("und", 0.0)
    found = contamination.find_items(d, spark.createDataFrame([(1, "the first text of all here and now")], "item_id long, text string"))
    assert [(r.doc_id, r.item_id, r.containment) for r in found.collect()] == [(1, 1, 1.0)] * 2
    kept = lines.dedup_lines(d).where("doc_id = 7").collect()
    assert {r.text for r in kept} == {"Der erste Text", "another text with the same id"}


def test_empty_vectors(spark):
    none = spark.createDataFrame([], "vec_id long, embedding array<float>")
    assert embeddings.near_duplicates(none).count() == 0
    only = spark.createDataFrame([(None, [1.0, 0.0]), (None, None), (1, [1.0, 0.0]), (1, [1.0, 0.0])], "vec_id long, embedding array<float>")
    assert sorted(map(str, ((r.vec_id, r.n_links, r.component_id, r.kept) for r in embeddings.near_duplicates(only).collect()))) == sorted(map(str, [(None, 0, None, True), (None, 0, None, True), (1, 1, 1, True), (1, 1, 1, True)]))


def test_pipeline(spark, small):
    from tokenizers import Tokenizer

    docs = [tuple(r) for r in spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text").orderBy("doc_id").collect()]
    items = [set(shingles(r.text).tolist()) for r in spark.read.parquet(f"{small}/benchmark.parquet").collect()]
    model = language.train(spark.read.parquet(f"{small}/documents.parquet"), crc_part("doc_id", 4) != 2)
    docs = [d for d, p in zip(docs, model.predict([t for _, t in docs]), strict=True) if p[0] != "und" and p[1] >= corpus_pipeline.LEAST_LANGUAGE_SCORE]
    docs = [(i, t) for (i, old), t in zip(docs, brute_lines(docs), strict=True) if t.strip() or t == old]
    first = roots(len(docs), similar_pairs([t for _, t in docs]))
    docs = [d for k, d in enumerate(docs) if first[k] == k]
    docs = [(i, t) for i, t in docs if not any(len(x & set(shingles(t).tolist())) >= 0.8 * len(x) for x in items)]
    library = Tokenizer.from_file(tokenizer_file())
    got = {r.doc_id: r.n_tokens for r in corpus_pipeline.run(spark, small).collect()}
    assert got == {i: len(library.encode(t, add_special_tokens=False).ids) for i, t in docs}
