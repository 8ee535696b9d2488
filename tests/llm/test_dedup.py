import hashlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from tests.llm.fixtures import SCHEMA, documents, frame, split_words
from tuplescout.llm import components, exact_dedup, jaccard_join, suffix_dedup


def key(r):
    return tuple((x is None, x) for x in r)


def test_radix_groups_equal_texts_only():
    texts = [b"", b"a", b"a\0", b"a", b"ab" * 100, b"ab" * 100, b"ab" * 100 + b"\0", b"", b"x" * 64, b"x" * 65]
    g = exact_dedup.radix_groups(texts)
    assert all((g[i] == g[j]) == (texts[i] == texts[j]) for i in range(len(texts)) for j in range(len(texts)))
    assert exact_dedup.radix_groups([]).size == 0


@pytest.mark.parametrize("bucket", [1 << 22, 300])
def test_exact_dedup_brute_force(spark, monkeypatch, bucket):
    monkeypatch.setattr(exact_dedup, "BUCKET_BYTES", bucket)
    rows = documents()
    got = exact_dedup.exact_dedup(frame(spark)).collect()
    groups = defaultdict(list)
    for r in rows:
        groups[r[1] or ""].append(r[0])
    want = []
    for text, ids in groups.items():
        top = max((i for i in ids if i is not None), default=None)
        want += [(i, top, len(ids), hashlib.sha256(text.encode()).hexdigest()) for i in ids]
    assert sorted(((r.doc_id, r.keep_id, r.group_size, r.text_sha256) for r in got), key=key) == sorted(want, key=key)
    assert sum(r.kept for r in got) == len(groups)
    assert all(r.doc_id == r.keep_id for r in got if r.kept)


def test_empty_tables(spark):
    empty = spark.createDataFrame([], SCHEMA)
    assert exact_dedup.exact_dedup(empty).count() == 0
    assert jaccard_join.jaccard_join(empty).count() == 0
    assert suffix_dedup.suffix_dedup(empty).count() == 0


def sets_of(rows, n):
    out = []
    for r in rows:
        w = split_words((r[1] or "").translate({i: i + 32 for i in range(65, 91)}))
        out.append({tuple(w[i : i + n]) for i in range(len(w) - n + 1)} if len(w) >= n else {tuple(w)} if w else set())
    return out


def brute_components(sets, percent):
    up = list(range(len(sets)))

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for i, a in enumerate(sets):
        for j in range(i):
            if a and sets[j] and 100 * len(a & sets[j]) >= percent * len(a | sets[j]):
                x, y = root(i), root(j)
                up[max(x, y)] = min(x, y)
    return [root(i) for i in range(len(sets))]


@pytest.mark.parametrize("n,percent,most,grams", [(4, 85, 2048, 1 << 22), (4, 85, 3, 1 << 22), (5, 80, 2048, 200), (2, 50, 4, 300)])
def test_jaccard_brute_force(spark, monkeypatch, n, percent, most, grams):
    monkeypatch.setattr(jaccard_join, "MOST_SETS", most)
    monkeypatch.setattr(jaccard_join, "MOST_GRAMS", grams)
    rows = documents()
    sets = sets_of(rows, n)
    roots = brute_components(sets, percent)
    least = defaultdict(lambda: None)
    for r, root in zip(rows, roots):
        if r[0] is not None and (least[root] is None or r[0] < least[root]):
            least[root] = r[0]
    want = [(r[0], len(s), least[root]) for r, s, root in zip(rows, sets, roots)]
    got = [tuple(r) for r in jaccard_join.jaccard_join(frame(spark), n, percent).collect()]
    assert sorted(got, key=key) == sorted(want, key=key)
    kept = jaccard_join.jaccard_components(frame(spark), n, percent).where("first").count()
    assert kept == len(set(roots))


def test_words_that_collide_under_polynomials_modulo_2_64(spark):
    bits = [bin(k).count("1") % 2 for k in range(1024)]
    a, b = ("".join("ab"[x ^ flip] for x in bits) for flip in (0, 1))
    rows = [(i, f"{w} is a word", "s", "u", "0", "b", "r") for i, w in enumerate((a, b, a))]
    got = {r.doc_id: r.component_id for r in jaccard_join.jaccard_join(frame(spark, rows)).collect()}
    assert got == {0: 0, 1: 1, 2: 0}
    sets = jaccard_join.ngram_sets(*texts_as_bytes([a, b, "", " x ", "x", "x\0", "abcdefgh", "abcdefghi", "abcdefgh\0", "Abcdefgh"]))
    assert len({s.tobytes() for s in sets}) == 8  # "x" and " x " are one, and so are the two cases of a letter


def texts_as_bytes(texts):
    b = [t.encode() for t in texts]
    return np.frombuffer(b"".join(b), np.uint8), np.concatenate([[0], np.cumsum([len(x) for x in b])]).astype(np.int64)


def test_keys_lose_no_link():
    rng = np.random.default_rng(2)
    for percent in (80, 85):
        for _ in range(300):
            n = int(rng.integers(1, 400))
            a = np.unique(rng.integers(0, 1 << 63, n).astype(np.uint64))
            change = int(rng.integers(0, jaccard_join.differing(n, n, percent) // 2 + 2))
            b = np.unique(np.concatenate([a[change:], rng.integers(0, 1 << 63, int(rng.integers(0, change + 1))).astype(np.uint64)]))
            inter = np.intersect1d(a, b).size
            if b.size and 100 * inter >= percent * (a.size + b.size - inter):
                assert np.intersect1d(jaccard_join.keys_of(a, percent), jaccard_join.keys_of(b, percent)).size


def test_components(spark, monkeypatch):
    rng = np.random.default_rng(1)
    edges = rng.integers(0, 300, (200, 2)).tolist()
    roots = components.roots_of_pairs(np.array([e[0] for e in edges]), np.array([e[1] for e in edges]), 300)
    forest = components.Forest(300)
    for a, b in edges:
        forest.join(a, b)
    assert (roots == forest.roots()).all()
    for most in (1 << 20, 17):
        monkeypatch.setattr(components, "LOCAL_EDGES", most)
        got = {r.node: r.root for r in components.connected(spark.createDataFrame(edges, "a long, b long")).collect()}
        assert got == {n: int(roots[n]) for e in edges if e[0] != e[1] for n in e}


def brute_removed(texts, length):
    count = Counter(t[i : i + length] for t in texts for i in range(len(t) - length + 1))
    for t in texts:
        gone = np.zeros(len(t) + 1, bool)
        for i in range(len(t) - length + 1):
            if count[t[i : i + length]] > 1:
                gone[i : i + length] = True
        gone = gone[: len(t)]
        runs = int((np.diff(np.concatenate([[0], gone.astype(int)])) == 1).sum())
        yield int(gone.sum()), runs, bytes(b for b, g in zip(t, gone) if not g)


@pytest.mark.parametrize("crowd", [2048, 1])
def test_suffix_dedup_brute_force(spark, monkeypatch, crowd):
    monkeypatch.setattr(suffix_dedup, "MOST_STRIPS", crowd)
    rows = documents()
    texts = [(r[1] or "").encode() for r in rows]
    want = [(r[0], len(t), n, runs, hashlib.sha256(kept).hexdigest()) for r, t, (n, runs, kept) in zip(rows, texts, brute_removed(texts, 200))]
    got = [tuple(r) for r in suffix_dedup.suffix_dedup(frame(spark)).collect()]
    assert sorted(got, key=key) == sorted(want, key=key)


def test_deep_shallow_sorts_and_joins_equal_suffixes():
    rng = np.random.default_rng(3)
    data = rng.integers(97, 99, 400).astype(np.uint8)
    data[200:300] = data[50:150]
    padded = np.concatenate([data, np.zeros(16, np.uint8)])
    at = np.arange(330)
    group = (at % 3).astype(np.int64)
    order, leaf = suffix_dedup.deep_shallow(padded, at, group, length=60, shallow=16)
    cut = [bytes(data[a : a + 60]) for a in at]
    assert [(group[i], cut[i]) for i in order] == sorted((group[i], cut[i]) for i in at)
    for k in range(1, len(order)):
        same = group[order[k]] == group[order[k - 1]] and cut[order[k]] == cut[order[k - 1]]
        assert (leaf[k] == leaf[k - 1]) == same


def test_blind_tries_compare_bytes_only_up_to_the_node():
    rng = np.random.default_rng(4)
    for alphabet, length, shallow in ((2, 61, 8), (1, 40, 8), (3, 200, 32), (2, 24, 24), (2, 30, 0)):
        data = rng.integers(97, 97 + alphabet, 1500).astype(np.uint8)
        for a, b in rng.integers(0, 1000, (8, 2)):
            data[b : b + 300] = data[a : a + 300].copy()
        at, group = np.arange(1200), rng.integers(0, 4, 1200)
        order, leaf = suffix_dedup.deep_shallow(np.concatenate([data, np.zeros(300, np.uint8)]), at, group, length, shallow)
        cut = [bytes(data[a : a + length]) for a in at]
        assert [(group[i], cut[i]) for i in order] == sorted((group[i], cut[i]) for i in at)
        same = [group[i] == group[j] and cut[i] == cut[j] for i, j in zip(order, order[1:])]
        assert (leaf[1:] == leaf[:-1]).tolist() == same


def test_bytes_that_were_not_sorted_are_not_removed():
    f = {"start": 1, "runs": np.array([0, 1], np.int32).tobytes(), "skip": 0, "size": 200, "digest": suffix_dedup._digest(b"x" * 200)}
    assert suffix_dedup._spans_of(b"a" + b"x" * 200, [f]).tolist() == [[1, 201]]
    with pytest.raises(RuntimeError):
        suffix_dedup._spans_of(b"a" + b"x" * 199 + b"y", [f])


def test_kept_rows_are_found_without_a_shuffle_of_the_texts(spark, tmp_path):
    import corpus_pipeline

    path, old = str(tmp_path / "docs"), spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.range(0, 1000, 1, 3).selectExpr("id as doc_id", "concat('text ', id) as text").write.parquet(path)
    docs = spark.read.parquet(path)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        from pyspark.sql import functions as F

        rows = docs.select("doc_id", F.monotonically_increasing_id().alias("uid")).where("doc_id % 7 = 3")
        kept = corpus_pipeline._kept(docs, rows)
        plan = kept._jdf.queryExecution().executedPlan().toString()
        assert "SortMergeJoin" not in plan and "hashpartitioning" not in plan
        assert sorted(r.doc_id for r in kept.collect()) == list(range(3, 1000, 7))
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", old)


def test_blocks_stay_whole_after_a_join(spark):
    """Sets joined by block with a small table: Spark makes that a join without a shuffle once it knows the sizes, and
    each block's sets lie in many tasks."""
    from pyspark.sql import functions as F

    from tuplescout.llm.common import cut

    m, settings = 40, {"spark.sql.autoBroadcastJoinThreshold": "-1", "spark.sql.adaptive.autoBroadcastJoinThreshold": "10m"}
    before = {k: spark.conf.get(k, None) for k in settings}
    for k, v in settings.items():
        spark.conf.set(k, v)
    try:
        grams = F.expr("unhex(repeat('0000000000000001', 400))")
        sets = cut(spark.range(20 * m, numPartitions=8).select((F.col("id") % 20).alias("block"), F.col("id").alias("uid"), grams.alias("grams")))
        sets = sets.join(cut(jaccard_join._parts_by(sets, "block").select("block", "parts")), "block")
        solved = jaccard_join._solved(sets.where("parts = 1").drop("parts"), 80)
        plan, found = solved._jdf.queryExecution().executedPlan().toString(), solved.collect()
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)
    assert "SortMergeJoin" in plan and "REPARTITION_BY_COL" in plan  # else the join's shuffle stands for it, and may go
    assert len(found) == 20 * m and all(r.root == r.uid % 20 for r in found)


def test_texts_are_cut_into_ngrams_once(spark, monkeypatch, tmp_path):
    """Sizes, names and keys of the sets come from one pass over the texts."""
    import uuid

    calls = tmp_path / "calls"
    calls.mkdir()
    packed = jaccard_join._buffers

    def counted(batches):
        for uids, *rest in packed(batches):
            for u in uids:
                (calls / f"{u}-{uuid.uuid4().hex}").touch()
            yield uids, *rest

    monkeypatch.setattr(jaccard_join, "_buffers", counted)
    rows = [(i, " ".join(f"w{i}_{j}" for j in range(9))) for i in range(12)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert jaccard_join.jaccard_join(docs).count() == 12
    assert len(list(calls.iterdir())) == 12
