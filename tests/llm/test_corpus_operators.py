"""Operators on the whole corpus, and the pipeline."""

import hashlib
import random
from collections import Counter

import pyarrow as pa
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from poscube.lineage import BATCH_BYTES
from poscube.llm import jaccard_join, mixing
from poscube.llm.components import components
from tests.llm.test_text_operators import words


def _brute(docs):
    sets = []
    for i, t in docs:
        w = words(t)
        sets.append((i, {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()))
    up = {i: i for i, _ in docs}

    def top(i):
        while up[i] != i:
            i = up[i]
        return i

    for x, (i, a) in enumerate(sets):
        for j, b in sets[:x]:
            if a and b and 100 * len(a & b) >= 80 * len(a | b):
                p, q = sorted((top(i), top(j)))
                up[q] = p
    return {i: (len(s), top(i)) for i, s in sets}


@pytest.fixture(scope="module")
def corpus():
    rng = random.Random(8)
    vocabulary = [f"v{i}" for i in range(400)]
    passage = rng.choices(vocabulary, k=60)
    docs, number = [], 100
    for _ in range(12):
        base = rng.choices(vocabulary, k=rng.randint(5, 150))
        for _ in range(rng.randint(1, 9)):
            own = list(base)
            for _ in range(rng.randint(0, 3)):
                own[rng.randrange(len(own))] = rng.choice(vocabulary)
            if rng.random() < 0.3:
                own += passage
            docs.append((number, " ".join(own)))
            number -= 1
    base = rng.choices(vocabulary, k=100)
    for k in range(60):  # one large family
        own = list(base)
        for _ in range(k % 4):
            own[rng.randrange(100)] = f"x{rng.randrange(10**6)}"
        docs.append((1000 + k, " ".join(own)))
    return [*docs, (2000, None), (2001, ""), (2002, " \t"), (2003, "one two"), (2004, "One  TWO"), (2005, "two one"), (2006, "long " * 3000)]


@pytest.mark.parametrize("rounds", (0, 1))
def test_components_equal_brute_force(spark, corpus, rounds):
    docs = spark.createDataFrame([(i, t, "clash", 0) for i, t in corpus], "doc_id long, text string, n string, g int")
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_join.linked(docs, rounds).collect()}
    assert got == _brute(corpus)


def test_one_of_each(spark, corpus):
    rows = [*corpus, corpus[0], (None, "a row without number and words of its own")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    kept = [r["doc_id"] for r in jaccard_join.one_of_each(docs).collect()]
    want = {i for i, (_, c) in _brute(corpus).items() if i == c}
    assert set(kept) - {None} == want and len(kept) == len(want) + 1
    assert jaccard_join.linked(docs.limit(0)).count() == 0


def test_long_chains(spark):
    links = spark.createDataFrame([(k, k + 1) for k in range(40)] + [(100, 101), (7, 7)], "a long, b long")
    got = {r["v"]: r["label"] for r in components(links).collect()}
    assert got == {**dict.fromkeys(range(41), 0), 100: 100, 101: 100}
    assert components(links.limit(0)).count() == 0


# --- op7


def test_targets_and_shares(spark):
    rng = random.Random(2)
    rows = [(i, "w " * rng.randint(0, 40), None, s) for i, s in enumerate(rng.choices(["a", "b", "c", None, "d"], [50, 5, 30, 10, 1], k=2000))]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    got = mixing.allocation(docs).collect()
    sizes, taken, target = {}, {}, {}
    for r in got:
        assert r["taken"] % max(1, r["size"]) == 0 and r["taken"] <= 2 * r["size"]
        sizes[r["source"]] = sizes.get(r["source"], 0) + r["size"]
        taken[r["source"]] = taken.get(r["source"], 0) + r["taken"]
        target[r["source"]] = r["target"]
    assert len(got) == len(rows) and all(r["source_size"] == sizes[r["source"]] for r in got)
    weights = dict(zip(["a", "b", "c", "d", None], [3, 1, 2, 3, 1], strict=True))
    budget, full = 1.5 * sum(sizes.values()), set()
    while True:  # the plain rule: cut what is above and share again
        level = (budget - sum(2 * sizes[s] for s in full)) / sum(w for s, w in weights.items() if s not in full)
        above = {s for s, w in weights.items() if s not in full and level * w > 2 * sizes[s]}
        if not above:
            break
        full |= above
    for s, w in weights.items():
        assert target[s] == pytest.approx(2 * sizes[s] if s in full else level * w)
        assert abs(taken[s] - target[s]) <= 90
    assert sum(taken.values()) <= budget + 1e-6
    assert sorted(map(tuple, mixing.allocation(docs).collect())) == sorted(map(tuple, got))
    mixed = mixing.mix(docs).collect()
    assert len(mixed) == sum(r["passes"] for r in got) and mixing.mix(docs).columns == docs.columns


def test_mixing_edges(spark):
    docs = spark.createDataFrame([(1, None, "a"), (2, "", None), (3, "x y", "a"), (3, "x y", "a"), (None, "z", "b")], "doc_id long, text string, source string")
    assert mixing.allocation(docs).count() == 5
    assert mixing.allocation(docs.limit(0)).count() == 0 and mixing.mix(docs.limit(0)).count() == 0


def _queue(rows, passes=2):
    """Fair queueing by plain sorting: words taken of each row, in the order of rows (doc_id, size, source)."""
    sources = sorted({s for _, _, s in rows}, key=lambda s: (s is None, s or ""))
    weight = {s: (3, 1, 2)[i % 3] for i, s in enumerate(sources)}
    size = {s: sum(n for _, n, t in rows if t == s) for s in sources}
    budget, full = 1.5 * sum(size.values()), set()
    while True:
        level = (budget - sum(2 * size[s] for s in full)) / max(1, sum(weight[s] for s in sources if s not in full))
        above = {s for s in sources if s not in full and level * weight[s] > 2 * size[s]}
        if not above:
            break
        full |= above
    target = {s: 2 * size[s] if s in full else level * weight[s] for s in sources}
    rank = {i: hashlib.md5(("" if d is None else str(d)).encode()).hexdigest() for i, (d, _, _) in enumerate(rows)}
    services = []
    for s in sources:
        done = 0
        for p in range(passes):
            for i in sorted((i for i, r in enumerate(rows) if r[2] == s and r[1]), key=lambda i: (rank[i], rows[i][0] is not None, rows[i][0] or 0, rows[i][1])):
                done += rows[i][1]
                services.append((done / target[s], rank[i], p, i))
    taken, spent = [0] * len(rows), 0
    for _, _, _, i in sorted(services):
        spent += rows[i][1]
        if spent > sum(target.values()):
            break
        taken[i] += rows[i][1]
    return taken


@pytest.mark.parametrize("at_once", (200_000, 3))
def test_queue_equals_brute_force(spark, monkeypatch, at_once):
    monkeypatch.setattr(mixing, "SORTED_AT_ONCE", at_once)
    rng = random.Random(9)
    rows = [(i, rng.choice([0, 1, 7, 30, 400]), s) for i, s in enumerate(rng.choices(["a", "b", "c", None, "d"], [50, 5, 30, 10, 1], k=300))]
    rows += [(1000, 5, "a")] * 80 + [(1001, 0, "e")] * 50 + [(None, 3, "c")] * 4
    names = "doc_id long, text string, source string, rank string, finish int, pass int, size string"
    docs = spark.createDataFrame([(d, "w " * n, s, "r", 1, 2, f"row {i}") for i, (d, n, s) in enumerate(rows)], names).repartition(7)
    want = _queue(rows)
    key = lambda i: (rows[i][0], rows[i][1], rows[i][2])
    total = Counter()
    for i, n in enumerate(want):
        total[key(i)] += n
    got = Counter()
    for r in mixing.allocation(docs).collect():
        got[r["doc_id"], r["size"], r["source"]] += r["taken"]
    assert got == total
    mixed = mixing.mix(docs)
    assert mixed.columns == docs.columns
    served = Counter(int(r["size"].split()[1]) for r in mixed.collect())
    words = Counter()
    for i, n in served.items():
        assert n <= 2
        words[key(i)] += n * rows[i][1]
    assert {k: n for k, n in words.items() if n} == {k: n for k, n in total.items() if n}
    copies = {served[i] for i, r in enumerate(rows) if r[0] == 1000}  # dealt in turn
    assert max(copies) - min(copies) <= 1


def test_mixing_of_empty_texts_only(spark):
    docs = spark.createDataFrame([(i, None if i % 2 else " ", "a" if i % 3 else None) for i in range(30)], "doc_id long, text string, source string")
    assert {r["taken"] for r in mixing.allocation(docs).collect()} == {0} and mixing.mix(docs).count() in range(61)


# --- pipeline


def test_pipeline(spark, sf_dir):
    docs = corpus_pipeline.table(spark, sf_dir, "documents")
    before = {r["doc_id"] for r in docs.select("doc_id").collect()}
    counts = []
    for name, stage in corpus_pipeline.STAGES:
        columns, docs = docs.columns, corpus_pipeline.staged(stage(spark, docs, sf_dir))
        counts.append(docs.count())
        assert name == corpus_pipeline.STAGES[-1][0] or docs.columns == columns
    assert counts[0] >= counts[1] >= counts[2] and counts[3] == counts[4]
    assert {r["doc_id"] for r in docs.collect()} <= before
    assert sorted(map(tuple, corpus_pipeline.run(spark, sf_dir).collect())) == sorted(map(tuple, docs.collect()))


def test_join_counts_shingles_in_small_batches(spark, monkeypatch):
    def sizes(batches):
        for batch in batches:
            yield pa.RecordBatch.from_pydict({"shingle": [batch.nbytes], "docs": [jaccard_join.FREQUENT]})

    monkeypatch.setattr(jaccard_join, "_repeated", sizes)
    docs = spark.range(2000).coalesce(1).select(F.col("id").alias("doc_id"), F.repeat(F.lit("twenty thousand long "), 1000).alias("text"))  # 42 MB in one task
    assert 0 < max(jaccard_join.frequent_shingles(docs)) < 2 * BATCH_BYTES
    assert spark.conf.get("spark.sql.execution.arrow.maxBytesPerBatch") != str(BATCH_BYTES)
