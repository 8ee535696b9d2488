import hashlib
import re
import sys
import tracemalloc
from collections import Counter

import corpus_pipeline
import duckdb
import numpy as np
import pyarrow as pa
import pytest
import regex
from pyspark.sql import functions as F

from tests.llm.fixtures import SCHEMA, documents, frame, split_words
from tuplescout.llm import bpe, chat, fingerprints, licences, mixing, quality, samples, toxicity

_tokenizer_assets = pytest.importorskip("tuplescout._tokenizer_assets")
sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
key = lambda r: tuple((x is None, x) for x in r)


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))


def test_bpe_equals_library(spark, library):
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    want = []
    for r in documents():
        ids = library.encode(r[1] or "", add_special_tokens=False).ids
        want.append((r[0], len(ids), sha(",".join(map(str, ids))), sha(library.decode(ids, skip_special_tokens=False))))
    got = [tuple(r) for r in bpe.encode_digests(frame(spark), path).collect()]
    assert sorted(got, key=key) == sorted(want, key=key)
    assert bpe.encode_digests(spark.createDataFrame([], SCHEMA), path).count() == 0


def test_bpe_hard_strings(library):
    v = bpe.Vocabulary.load(_tokenizer_assets.path("byte_bpe_50k.json"))
    e = bpe.Encoder(v)
    rng = np.random.default_rng(0)
    texts = ["", "aaaa" * 99, "  \n\n x", "it's WE'LL 12 345", "é́\U0001f600 中文字", "<|endoftext|><|endoftext|> <|endof", "\0\x01\x7f"]
    texts += ["".join(chr(int(c)) for c in rng.integers(32, 700, 80)) for _ in range(50)]
    for t in texts:
        ids = e.encode(t)
        assert ids == library.encode(t, add_special_tokens=False).ids
        assert v.decode(ids) == t


@pytest.mark.parametrize("part,sent", [(100_000, 8 << 20), (2, 0)])
def test_mixing_matches_sql_and_targets(spark, monkeypatch, part, sent):
    monkeypatch.setattr(mixing, "ROWS_A_PART", part)
    monkeypatch.setattr(mixing, "BROADCAST_BYTES", sent)
    rows = documents()
    if not sent:  # one source with a third of the rows, and hundreds of small ones, like hosts of URLs
        rows += [(1000 + i, f"w {i} " * (i % 9), "hot" if i % 3 == 0 else f"https://h{i}.example/", "u", "0", "b", "r") for i in range(700)]
    got = [tuple(r) for r in mixing.mix(frame(spark, rows)).collect()]
    con = duckdb.connect()
    con.execute("CREATE TABLE documents (doc_id BIGINT, text VARCHAR, source VARCHAR)")
    con.executemany("INSERT INTO documents VALUES (?, ?, ?)", [r[:3] for r in rows])
    want = con.sql(mixing.ORACLE).fetchall()
    assert sorted(got, key=key) == sorted(want, key=key)
    assert all(t <= 2 * s for _, s, _, _, t in got)
    if not sent:
        return  # sources of equal size can't be told apart below
    by = {}
    for (_, s, source_size, target, t) in got:
        by[source_size, target] = by.get((source_size, target), 0) + t
    assert all(abs(t - target) <= 1 and target <= 2 * size for (size, target), t in by.items())
    assert abs(sum(by.values()) - 1.5 * sum(len(split_words(r[1])) for r in rows)) < 5
    assert mixing.mix(spark.createDataFrame([], SCHEMA)).count() == 0


CONV = "conv_id long, turn long, role string, text string, slot string, start string"


def conversations():
    rng = np.random.default_rng(4)
    rows = []
    for c in range(12):
        n = int(rng.integers(1, 14))
        for t in range(n):
            role = "system" if t == 0 and c % 3 == 0 else ["user", "assistant"][t % 2]
            rows.append((c, t, role, " ".join("w%d" % x for x in rng.integers(0, 99, int(rng.integers(0, 260)))), "x", "y"))
    rows += [(50, None, None, None, "x", "y"), (50, 1, "assistant", "", "x", "y"), (None, 1, "user", "### user: </turn>\n\\b \\\\ <#>", "x", "y"), (None, 2, "assistant", "a: b\n### c: d </turn>\n", "x", "y"),
             (60, 1, "assistant", "same", "x", "y"), (60, 1, "assistant", "same", "x", "y"), (61, 1, "a:b#<\\", "odd role", "x", "y"), (62, 0, "assistant", "long " * 3000, "x", "y")]
    return rows


def test_chat_reads_back_what_went_in(spark):
    rows = conversations()
    got = {r.conv_id: r for r in chat.chat_digests(spark.createDataFrame(rows, CONV)).collect()}
    rows += [(-7, 0, "user", chat.HOSTILE, "", ""), (-7, 1, "assistant", chat.HOSTILE, "", "")]
    for c in {r[0] for r in rows}:
        turns = sorted(((r[1] is not None, r[1] or 0, r[2] or "", r[3] or "") for r in rows if r[0] == c))
        assert got[c].n_turns == len(turns)
        assert got[c].turns_sha256 == sha("".join(f"{t[2]}\n{t[3]}\n" for t in turns)), c
        loss = "".join(t[3] for t in turns if t[2] == "assistant")
        assert (got[c].loss_chars, got[c].loss_sha256) == (len(loss), sha(loss)), c
    assert len(got) == len({r[0] for r in rows})
    con = duckdb.connect()
    con.execute("CREATE TABLE conversations (conv_id BIGINT, turn BIGINT, role VARCHAR, text VARCHAR)")
    con.executemany("INSERT INTO conversations VALUES (?, ?, ?, ?)", [r[:4] for r in rows[:-2]])
    want = con.sql(chat.ORACLE).fetchall()
    assert sorted((tuple(r) for r in got.values()), key=key) == sorted(want, key=key)


def test_chat_whole_windows_keep_budget_system_and_mask(spark):
    rows = [r for r in conversations() if r[0] is not None and r[0] < 12]
    rows += [(100, t, "system" if t == 0 else ["assistant", "user"][t % 2], "w " * (200 if t == 0 else 86), "x", "y") for t in range(14)]
    rows += [(101, t, "system" if t == 0 else ["assistant", "user"][t % 2], "w " * (600 if t == 0 else 30), "x", "y") for t in range(5)]
    rows += [(102, t, ["assistant", "user"][t % 2], "w " * (450 if t == 3 else 60), "x", "y") for t in range(8)]
    repeats = Counter()
    for w in chat.windows(spark.createDataFrame(rows, CONV)).collect():
        lines = w.formatted.split(chat.CLOSE)[:-1]
        own = lines[w.n_repeated :]
        size = [len(split_words(x.split(": ", 1)[1])) + chat.TURN_COST for x in lines]
        assert sum(size) <= chat.BUDGET or (len(own) == 1 and w.n_repeated <= 1)
        repeats[w.conv_id] += w.n_repeated
        if w.conv_id % 3 == 0 and w.conv_id < 12 or w.conv_id in (100, 101):
            assert lines[0].startswith("### system: ")
        assert len(w.loss_spans) == sum(x.startswith("### assistant: ") for x in own)
    assert repeats[100] and repeats[102]
    assert chat.windows(spark.createDataFrame([], CONV)).count() == 0


def brute_licence(text):
    """Each template's best run of words, by trying every run; of those found the one with most bigrams in common."""
    w, found = licences.words_of(text), []
    grams = [f"{a} {b}" for a, b in zip(w, w[1:])]
    for k, (name, body) in enumerate(sorted(licences.TEMPLATES.items())):
        t, best = set(licences.bigrams_of(body)), None
        for i in range(len(grams)):
            for j in range(i + 1, min(len(grams), i + int(len(t) * 1.5 + 1e-9)) + 1):
                x = set(grams[i:j])
                dice = 2.0 * len(x & t) / (len(x) + len(t))
                if dice >= licences.LEAST and (best is None or (-dice, i, j) < best[:3]):
                    best = -dice, i, j, len(x & t)
        if best:
            found.append((-best[3], k, (name, round(-best[0], 6), best[1] + 1, best[2] - best[1] + 1)))
    return min(found)[2] if found else (None, 0.0, None, None)


def test_licences_brute_force(spark):
    names, rng = sorted(licences.TEMPLATES), np.random.default_rng(5)
    wrapped = lambda t, n, mark: "\n".join(mark + " ".join(t.split(" ")[a : a + n]) for a in range(0, len(t.split(" ")), n))
    mit, apache = licences.TEMPLATES["mit-text"], licences.TEMPLATES["apache-2.0-notice"]
    texts = [licences.TEMPLATES[n] for n in names]
    texts += ["import os\n\n" + wrapped(mit, 12, "# ") + "\n\ndef f(x):\n    return x\n" * 9, "Some prose here. " + wrapped(apache, 9, " * ") + " and then more of it",
              "Released under the MIT License.", "text\nreleased UNDER the mit license\nmore", "we said it is Released under the MIT License, and so on", "license", None, "", "All rights reserved.",
              " ".join([licences.TEMPLATES["mpl-2.0"]] * 3), "the license of the software " * 40, "x " * 500 + "Released under the\tMIT  License" + " y" * 500]
    for name in ("apache-2.0-notice", "gpl-3.0", "mit", "bsd"):  # words changed, dropped and put in
        for _ in range(4):
            w = licences.TEMPLATES[name].split(" ")
            for _ in range(int(rng.integers(1, 2 + len(w) // 12))):
                at = int(rng.integers(0, len(w)))
                w[at : at + int(rng.integers(0, 2))] = ["changed"] * int(rng.integers(0, 3))
            texts.append("before it " + " ".join(w) + " after it")
    rows = [(i, t, "s", "u") for i, t in enumerate(texts)] + [(3, texts[3], "s", "u"), (None, texts[0], "s", "u")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, words string, grams string")
    got = [tuple(r) for r in licences.licence_scan(docs).collect()]
    want = [(r[0], *brute_licence(r[1] or "")) for r in rows]
    assert sorted(got, key=key) == sorted(want, key=key)
    by = {r[0]: r[1:] for r in got}
    assert [by[k][:2] for k in range(len(names))] == [(n, 1.0) for n in names]  # a template's own text scores 1
    assert by[len(names)][:2] == ("mit-text", 1.0) and by[len(names) + 1][:2] == ("apache-2.0-notice", 1.0)
    con = duckdb.connect()
    con.execute("CREATE TABLE documents (doc_id BIGINT, text VARCHAR)")
    con.executemany("INSERT INTO documents VALUES (?, ?)", [r[:2] for r in rows])
    assert sorted(got, key=key) == sorted(con.sql(licences.oracle()).fetchall(), key=key)
    assert licences.licence_scan(spark.createDataFrame([], SCHEMA)).count() == 0


def test_telling_words_cover_what_may_lack():
    for text in licences.TEMPLATES.values():
        grams = set(licences.bigrams_of(text))
        telling = set(licences.telling_words(licences.TEMPLATES, licences.LEAST))
        lacking = [g for g in grams if not set(g.split(" ")) & telling]
        assert len(lacking) < licences.LEAST / (2 - licences.LEAST) * len(grams)


def generalised_jaccard(a, b):
    a, b = Counter(a.split()), Counter(b.split())
    union = sum((a | b).values())
    return sum((a & b).values()) / union if union else 1.0


def test_fingerprints(spark):
    rows = documents()
    got = fingerprints.fingerprint(frame(spark)).collect()
    order = sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1] or ""))
    texts = [r[1] or "" for r in order]
    want = [(r[0], len(t), sha(fingerprints.edited(t, texts[(i + 1) % len(texts)]))) for i, (r, t) in enumerate(zip(order, texts))]
    assert sorted(((r.doc_id, r.n_chars, r.edited_sha256) for r in got), key=key) == sorted(want, key=key)
    prints = {}
    by_id = {r[0]: r[1] or "" for r in rows}
    for r in got:
        if r.doc_id is not None:
            prints.setdefault(by_id[r.doc_id], set()).add(r.fingerprint)
    assert all(len(p) == 1 for p in prints.values())
    assert fingerprints.fingerprint(spark.createDataFrame([], SCHEMA)).count() == 0
    assert fingerprints.fingerprint(frame(spark, rows[:1])).first().near_next == 1.0


def test_fingerprints_have_all_samples(spark):
    rows = fingerprints.fingerprint(frame(spark)).collect()
    prints = [p for r in rows for p in (r.fingerprint, r.edited_fingerprint) if p != "-"]
    assert fingerprints.SAMPLES == 128 and prints and {len(p) for p in prints} == {4 * 128}
    assert all((r.near_edited * 128).is_integer() and (r.near_next * 128).is_integer() for r in rows)


def test_fingerprints_do_not_depend_on_groups(spark, monkeypatch):
    s = fingerprints.Sampler()
    texts = ["", "a b a c", "a b c", "d e", *(" ".join(f"t{x % 7}" for x in range(n)) for n in (5, 90, 700)), " ".join(f"t{x}" for x in range(3000))]
    alone = [fingerprints.written(s.codes([t])[0]) for t in texts]
    assert alone[0] == "-" and [fingerprints.written(c) for c in s.codes(texts)] == alone
    monkeypatch.setattr(fingerprints, "HELD_KEYS", 100)
    assert [fingerprints.written(c) for c in s.codes(texts)] == alone
    rows = [(k, t, "s", "u", "0", "b", "r") for k, t in enumerate(texts * 5)]
    batch = lambda: [pa.RecordBatch.from_pydict({"part": [0] * 40 + [0], "ahead": [False] * 40 + [True], "doc_id": list(range(41)), "text": (texts * 6)[:41]})]
    want = [r for b in fingerprints._stream(iter(batch())) for r in b.to_pylist()]
    assert [r["doc_id"] for r in want] == list(range(40)) and len(rows) == 40
    monkeypatch.setattr(fingerprints, "GROUP_CHARS", 50)
    assert [r for b in fingerprints._stream(iter(batch())) for r in b.to_pylist()] == want


def test_range_of_many_bounds(spark):
    bounds = sorted({x * x % 7919 for x in range(300)})
    for n in (0, 1, 2, 7, 30, len(bounds)):
        b = bounds[:n]
        got = spark.range(-5, 8000, 37).select("id", fingerprints._range_of(F.col("id"), b).alias("p")).collect()
        assert all(r.p == sum(x <= r.id for x in b) for r in got)


def test_likeness_is_unbiased_at_the_production_setting(spark):
    """near_edited and near_next of the registered operator against the true generalised Jaccard."""
    rng = np.random.default_rng(7)
    rows, last = [], ""
    for i in range(400):
        words_ = [f"r{i // 4}t{x}" for x in rng.integers(0, int(rng.integers(5, 400)), int(rng.integers(1, 600)))]
        last = " ".join([*last.split()[: int(rng.integers(0, 300))], *words_])
        rows.append((i, last, "s", "u", "0", "b", "r"))
    got = sorted(fingerprints.fingerprint(frame(spark, rows)).collect())
    texts = [r[1] for r in rows]
    errors = []
    for i, r in enumerate(got):
        after = texts[(i + 1) % len(texts)]
        for seen, other in ((r.near_edited, fingerprints.edited(texts[i], after)), (r.near_next, after)):
            true = generalised_jaccard(texts[i], other)
            errors.append((seen - true) / max(0.02, (true * (1 - true) / fingerprints.SAMPLES) ** 0.5))
    # in units of the standard error of 128 independent samples
    assert abs(np.mean(errors)) < 0.15 and 0.8 < np.std(errors) < 1.15 and np.abs(errors).max() < 5


def test_gamma_quantiles():
    rng = np.random.default_rng(1)
    seen = np.sort(rng.gamma(2, 1, 200_000))
    for q in (0.001, 0.1, 0.5, 0.9, 0.999):
        assert abs(fingerprints.gamma_quantiles(np.array([q]))[0] - seen[int(q * seen.size)]) < 0.05 * seen[int(q * seen.size)]
    small = fingerprints.gamma_quantiles(np.array([2.0**-25]))[0]
    assert abs(small - (2 * 2.0**-25) ** 0.5) < 1e-3 * small


def labelled(spark, n=400):
    rng = np.random.default_rng(9)
    docs, labels = [], []
    for i in range(n):
        bad, rude = bool(rng.random() < 0.3), bool(rng.random() < 0.25)
        w = ["word%d" % x for x in rng.integers(0, 50, int(rng.integers(20, 300)))]
        if rude:
            for p in rng.integers(0, len(w), 3):
                w[int(p)] = str(rng.choice(["vileone", "viletwo"]))
        docs.append((i, " ".join(x + "%%%" if bad else x for x in w), "u", "s"))
        if i % 5:
            labels.append((i, int(not bad), int(rude)))
    docs += [(9000, None, "u", "s"), (9001, "", "u", "s"), (None, "null id", "u", "s"), docs[0]]
    return spark.createDataFrame(docs, "doc_id long, text string, uid string, score string"), spark.createDataFrame(labels + labels[:2], "doc_id long, quality int, toxic int"), labels


@pytest.mark.parametrize("run,column,modulus,held", [(quality.quality, 1, 5, 0), (toxicity.toxicity, 2, 4, 2)])
def test_classifiers_held_out(spark, run, column, modulus, held):
    import zlib

    docs, frame_, labels = labelled(spark)
    got = run(docs, frame_).collect()
    assert len(got) == 404 and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.3) for r in got)
    by = {r.doc_id: r for r in got}
    assert all(by[i].held_out == (zlib.crc32(str(i).encode()) % modulus == held) for i in range(400))
    out = [(by[row[0]].predicted, row[column]) for row in labels if by[row[0]].held_out]
    assert sum(p == y for p, y in out) / len(out) > 0.85
    empty = run(docs, spark.createDataFrame([], "doc_id long, quality int, toxic int")).collect()
    assert len(empty) == 404 and all(0 <= r.score <= 1 for r in empty)
    assert run(spark.createDataFrame([], "doc_id long, text string"), frame_).count() == 0


def test_network_gradient_learns_and_covers_whole_text():
    chunks = quality.Chunks.of(np.arange(1200, dtype=np.int64).astype(np.uint8), np.array([0, 0, 512, 1200]))
    codes = chunks.codes(slice(None))
    assert chunks.row.tolist() == [0, 1, 2, 2] and codes.shape == (4, quality.CHUNK) and (codes[0] == quality.PAD).all()
    assert codes[3][0] == (512 + 448) % 256 and (codes[3][1200 - 960 :] == quality.PAD).all()


def test_network_trains_on_all_chunks():
    # what tells the labels apart stands in one chunk of 24 only
    rng = np.random.default_rng(3)
    y = (np.arange(300) % 2).astype(float)
    texts = [bytearray(rng.integers(97, 107, 24 * 448, dtype=np.uint8).tobytes()) for _ in y]
    for t, good in zip(texts, y):
        if good:
            t[13 * 448 : 13 * 448 + 300] = b"QZ! " * 75
    net = quality.train([bytes(t) for t in texts], y, np.ones(300))
    p = net.probabilities(*quality.packed([bytes(t) for t in texts]))
    assert ((p >= 0.5) == y).mean() > 0.75


def test_pipeline_small(spark, tmp_path):
    pipeline = pytest.importorskip("corpus_pipeline")
    docs, labels, _ = labelled(spark)
    docs.withColumn("source", docs.uid).write.parquet(f"{tmp_path}/documents.parquet")
    labels.write.parquet(f"{tmp_path}/labels.parquet")
    got = pipeline.run(spark, str(tmp_path))
    assert got.columns == ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
    assert 0 < got.count() < 2 * 404
    stage = dict(pipeline.STAGES)
    d = spark.read.parquet(f"{tmp_path}/documents.parquet")
    for name in ("quality", "exact_dedup", "near_dedup", "mix"):
        assert stage[name](spark, d, str(tmp_path)).columns == d.columns, name
    assert re.fullmatch("[0-9a-f]{64}", got.first().ids_sha256)


def test_pipeline_stages_row_by_row(spark, tmp_path):
    """Each stage on nulls, empty texts, repeated rows and clashing columns against brute force, and on an empty table."""
    pipeline = pytest.importorskip("corpus_pipeline")
    from tests.llm.test_dedup import brute_components, sets_of

    rows = documents()
    docs, folder = frame(spark), str(tmp_path)
    spark.createDataFrame([(i, int(i % 3 > 0), 0) for i in range(60)], "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    stage, full = dict(pipeline.STAGES), lambda df: sorted(map(tuple, df.collect()), key=key)
    model = quality.learn(docs, spark.read.parquet(f"{folder}/labels.parquet"))
    score = lambda t: float(model.probabilities(*quality.packed([(t or "").encode()]))[0])
    assert full(stage["quality"](spark, docs, folder)) == sorted((r for r in rows if score(r[1]) >= quality.THRESHOLD), key=key)
    best = {}
    for r in rows:
        t = r[1] or ""
        if t not in best or (r[0] is not None, r[0] or 0) > (best[t][0] is not None, best[t][0] or 0):
            best[t] = r
    got = full(stage["exact_dedup"](spark, docs, folder))
    assert sorted(((r[0], r[1] or "") for r in got), key=key) == sorted(((r[0], t) for t, r in best.items()), key=key)
    sets = sets_of(rows, 5)
    roots = brute_components(sets, 80)
    got = full(stage["near_dedup"](spark, docs, folder))
    least = {}
    for r, root in zip(rows, roots):
        now = (r[0] is None, r[0] or 0)
        least[root] = min(least.get(root, now), now)
    assert sorted((r[0] is None, r[0] or 0) for r in got) == sorted(least.values())
    taken = Counter({(r.doc_id, r.size): 0 for r in mixing.mix(docs).collect()})
    for r in mixing.mix(docs).collect():
        if r.taken:
            taken[r.doc_id, r.size] += -(-r.taken // r.size)
    got = Counter((r[0], len(split_words(r[1]))) for r in full(stage["mix"](spark, docs, folder)))
    assert got == +taken
    empty = spark.createDataFrame([], SCHEMA)
    for name in ("quality", "exact_dedup", "near_dedup", "mix"):
        out = stage[name](spark, empty, folder)
        assert out.columns == empty.columns and out.count() == 0, name
    assert stage["encode"](spark, empty, folder).count() == 0


def test_rows_of_a_shuffled_plan_are_written_once(spark, tmp_path):
    from tuplescout.llm.common import steady

    frame(spark).write.parquet(f"{tmp_path}/d.parquet")
    scan = spark.read.parquet(f"{tmp_path}/d.parquet")
    assert steady(scan) is scan
    narrow = scan.select("doc_id", "text").where("doc_id > 3")
    assert steady(narrow) is narrow
    shuffled = scan.repartition(5)
    assert steady(shuffled) is not shuffled and steady(shuffled).count() == scan.count()


def test_samples_are_bounded_by_bytes_of_whole_rows(spark):
    rows = [(i, i % 2, "x" * (i * 37 % 90)) for i in range(60)]
    df = spark.createDataFrame(rows, "doc_id long, y int, text string").repartition(4)
    place = {r.doc_id: r.place for r in df.selectExpr("doc_id", "xxhash64(doc_id) place").collect()}
    for most in (0, 1, 400, 1 << 20):
        want = []
        for y in (0, 1):
            total = 0
            for i, _, text in sorted((r for r in rows if r[1] == y), key=lambda r: place[r[0]]):
                if total < most:
                    want.append((i, y, text))
                total += len(text)
        assert [tuple(r) for r in samples.gathered(df, "y", "text", most)] == want
    assert samples.gathered(df.limit(0), "y", "text", 10) == []


def test_classifiers_take_very_long_texts(spark):
    docs, frame_, _ = labelled(spark, 60)
    long = spark.createDataFrame([(5000, "word1 " * 300_000, "u", "s"), (5001, "x" * 1_000_000, "u", "s")], docs.schema)
    for run in (quality.quality, toxicity.toxicity):
        got = {r.doc_id: r.score for r in run(docs.unionByName(long), frame_).collect()}
        assert 0 <= got[5000] <= 1 and 0 <= got[5001] <= 1


def test_bpe_in_pieces_equals_library(library, monkeypatch):
    for name, size in (("GROUP_CHARS", 64), ("LEARN_BYTES", 20), ("KNOWN_BYTES", 4000)):
        monkeypatch.setattr(bpe, name, size)
    e = bpe.Encoder(bpe.Vocabulary.load(_tokenizer_assets.path("byte_bpe_50k.json")))
    rng = np.random.default_rng(3)
    texts = ["", "a", "x" * 200, "é\U0001f600中 <|endoftext|>" * 40, " ".join(f"w{i}'s" for i in range(300)), "", " \n" * 90 + "end"]
    texts += ["".join(chr(int(c)) for c in rng.integers(32, 700, int(n))) for n in rng.integers(0, 400, 40)]
    ids = [library.encode(t, add_special_tokens=False).ids for t in texts]
    assert list(e.digests(texts)) == [(len(i), sha(",".join(map(str, i))), sha(library.decode(i, skip_special_tokens=False))) for i in ids]


@pytest.mark.parametrize("most", [0, 2, 32, 1 << 40])
def test_bpe_index_in_rounds_or_one_by_one_equals_library(library, monkeypatch, most):
    monkeypatch.setattr(bpe, "MOST_ENTRIES", most)
    v, rng = bpe.Vocabulary.load(_tokenizer_assets.path("byte_bpe_50k.json")), np.random.default_rng(5)
    words = ["", "a", "", "a" * 101, "lol" * 30, "aab" * 9, "x" * 6 + "y" * 7] + [c * n for c in "-=eé中" for n in range(1, 18)]
    words += ["".join(rng.choice(list("etaoinshrdluéü"), int(n))) for n in rng.integers(1, 60, 1000)]
    words = [w for w in words if len(library.pre_tokenizer.pre_tokenize_str(w)) < 2]
    assert len(words) > 1000
    assert v.encode_words([w.encode() for w in words]) == [library.encode(w, add_special_tokens=False).ids for w in words]
    assert v.encode_words([]) == [] and v.encode_words([b"", b""]) == [[], []]


def test_bpe_splits_alike_with_both_patterns():
    e, each = bpe.Encoder(bpe.Vocabulary.load(_tokenizer_assets.path("byte_bpe_50k.json"))), regex.compile(bpe.SPLIT).findall
    points = [chr(c) for c in [*range(0xD800), *range(0xE000, 0x10000)]]
    for text in ("".join(points), *(f"{a}".join(points) for a in ("a", " ", "  ", "1", "!", "'s"))):
        assert e.basic.findall(text) == each(text)
    rng = np.random.default_rng(6)
    some = list(" \n\t\x1c\x85\xa0\u2003\u3000'strevmldaZ09²½Ⅷé\u0301中_-!\0\u200b\ufeff")
    for _ in range(3000):
        text = "".join(rng.choice(some, 40))
        assert e.basic.findall(text) == each(text)
        assert [w for p in e.pieces(text + "\U0001d400\U0001f600 a") for w in p] == each(text + "\U0001d400\U0001f600 a")


def test_bpe_calls_no_function_for_each_new_word(library):
    e = bpe.Encoder(bpe.Vocabulary.load(_tokenizer_assets.path("byte_bpe_50k.json")))
    rng = np.random.default_rng(7)
    words = ["".join(w) for w in rng.choice(list("etaoinshrdlu"), (20_000, 9))]
    calls, text = Counter(), " ".join(words)
    sys.setprofile(lambda frame, event, arg: calls.update((event,)))
    try:
        (found,) = e.digests([text])
    finally:
        sys.setprofile(None)
    assert calls["call"] + calls["c_call"] < 2 * len(words)  # 23 for each word when each join was a step of its own
    ids = library.encode(text, add_special_tokens=False).ids
    assert found == (len(ids), sha(",".join(map(str, ids))), sha(text))


def test_bpe_memory_is_bounded():
    e = bpe.Encoder(bpe.Vocabulary.load(_tokenizer_assets.path("byte_bpe_50k.json")))
    tracemalloc.start()
    try:
        for part in range(2):  # 100,000 words each, all different
            for _ in e.digests([" ".join(f"{part}q{i:x}" for i in range(100_000))]):
                pass
        assert tracemalloc.get_traced_memory()[1] < 40 << 20
    finally:
        tracemalloc.stop()


def test_pipeline_gives_python_batches_of_bounded_bytes(spark):
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    docs = spark.range(400, numPartitions=1).select(F.col("id").alias("doc_id"), F.repeat(F.lit("x "), 25_000).alias("text"))

    def sizes(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([b.nbytes])], names=["n"])

    try:
        corpus_pipeline.encode(spark, docs, "")
        assert max(r.n for r in docs.mapInArrow(sizes, "n long").collect()) < 5 << 20
        spark.conf.set(name, 1 << 20)
        corpus_pipeline.encode(spark, docs, "")
        assert spark.conf.get(name).startswith(str(1 << 20))  # a session's own bound stays
    finally:
        spark.conf.unset(name)
