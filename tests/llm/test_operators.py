"""Operators on small tables with nulls, empty and long texts, ties, repeated rows and extra columns."""

import random
import zlib

import numpy as np
import pyarrow as pa
import pytest

import brute
from arbora.llm import decontaminate, language, lines, packing, quality, registry, rules, scoring, setjoin, substrings
from arbora.llm import text as T

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, score double, bucket int, dropped string"


def make_documents(seed=1, n=120):
    r = random.Random(seed)
    vocab = ["".join(r.choice("abcdeéßñ") for _ in range(r.randint(1, 6))) for _ in range(300)]
    line = lambda k: " ".join(r.choice(vocab) for _ in range(k)).capitalize() + "."
    common, passage = line(14) + " padding to forty characters", [line(30) for _ in range(3)]
    docs = []
    for i in range(n):
        body = [line(r.randint(3, 25)) for _ in range(r.randint(1, 8))]
        if i % 4 == 0:
            body.insert(r.randint(0, len(body)), common if i % 8 else "  " + common.upper() + "\t")
        if i % 5 == 0:
            body.append(r.choice(passage))
        docs.append("\n".join(body))
    for i in range(40, 60):  # copies and near copies
        words = docs[i % 3].split(" ")
        if i % 2:
            words[r.randint(0, len(words) - 1)] = "changed"
        docs[i] = " ".join(words)
    docs[70], docs[71], docs[72], docs[73], docs[74] = None, "", " \n\t\n ", "one", "One  "
    docs[75] = "same words " * 400
    docs[76] = "x\x1cy \x85 Ünï 12٣ 日本語 " * 3
    docs[77] = "\n".join([line(12)] * 70 + [common] * 3 + [line(9)] * 70)
    return [(i, t) for i, t in enumerate(docs)]


@pytest.fixture(scope="module")
def docs():
    rows = make_documents()
    return rows + [rows[5], rows[41]]  # repeated rows


def frame(spark, rows):
    return spark.createDataFrame([(i, t, "en" if (i or 0) % 3 else "fr", "s0" if (i or 0) % 2 else None, 7, 0.5, 3, "x") for i, t in rows], SCHEMA).repartition(3)


def rows_of(df, *columns):
    return sorted(tuple(r) for r in df.select(*columns).collect())


@pytest.fixture(scope="module")
def table(spark, docs):
    return frame(spark, docs)


@pytest.fixture(scope="module")
def empty(spark):
    return frame(spark, [])


def items(docs):
    words = docs[10][1].split()
    return [(1, " ".join(words[3:20])), (2, "nothing of this kind is anywhere in the documents at all"), (3, "one"), (4, None), (5, ""), (1, " ".join(words[3:20])), (6, " ".join(words[5:11])), (None, "x")]


def test_jaccard(spark, docs, table, empty):
    assert rows_of(setjoin.jaccard_components(table), "doc_id", "n_shingles", "component_id") == brute.jaccard(docs)
    assert setjoin.jaccard_components(empty).count() == 0
    kept = sorted(r["doc_id"] for r in setjoin.keep_one(table).collect())
    assert kept == sorted({c for _, _, c in brute.jaccard(docs)})


def test_jaccard_many_near_copies(spark):
    r = random.Random(3)
    base = [f"w{i}" for i in range(60)]
    rows = []
    for i in range(150):
        w = list(base)
        for _ in range(r.randint(0, 4)):
            w[r.randint(0, 59)] = f"e{r.randint(0, 9)}"
        rows.append((1000 - i, " ".join(w)))
    assert rows_of(setjoin.jaccard_components(frame(spark, rows)), "doc_id", "n_shingles", "component_id") == brute.jaccard(rows)


def test_jaccard_links_of_near_copies(spark):
    r = random.Random(4)
    base = [f"w{i}" for i in range(60)]
    rows = [(7, " ".join(base)), (3, " ".join(base))]
    for i in range(40):
        w = list(base)
        w[r.randint(0, 59)] = f"e{i}"
        rows.append((100 - i, " ".join(w)))
    sets = {d: {tuple(w[i : i + 4]) for i in range(len(w) - 3)} for d, t in rows if d != 7 for w in [t.split(" ")]}
    want = {(a, b) for a in sets for b in sets if a < b and 100 * len(sets[a] & sets[b]) >= 85 * len(sets[a] | sets[b])}
    got = [tuple(sorted((x["a"], x["b"]))) for x in setjoin.jaccard_links(frame(spark, rows)).collect()]
    assert len(got) == len(set(got)) and set(got) == want and len(want) > 40
    assert "n_links" not in setjoin.jaccard_components(frame(spark, rows)).columns


def test_jaccard_without_ids_and_with_shared_ids(spark):
    words = [f"w{i}" for i in range(80)]
    near = " ".join([*words[:79], "other"])
    rows = [(5, " ".join(words)), (None, near), (None, "some text of its own that is here"), (1, "same words in both of the rows"), (None, "Same words in both of the rows"), (None, None), (7, "first of two texts with one id"), (7, "the second of them is about something else"), (7, "the second of them is about something else")]
    got = sorted(map(tuple, setjoin.jaccard_components(frame(spark, rows)).collect()), key=str)
    assert got == sorted([(5, 77, 5), (None, 77, 5), (None, 5, None), (1, 4, 1), (None, 4, 1), (None, 0, None), (7, 4, 7), (7, 5, 7), (7, 5, 7)], key=str)
    kept = sorted((tuple(r) for r in setjoin.keep_one(frame(spark, rows)).select("doc_id", "text").collect()), key=str)
    assert kept == sorted([r for i, r in enumerate(rows) if i != 8], key=str)


def test_jaccard_long_lists_and_hot_tokens(spark, monkeypatch):
    monkeypatch.setattr(setjoin, "BLOCK", 8)
    monkeypatch.setattr(setjoin, "TURNS", 1)
    monkeypatch.setattr(setjoin, "BROADCAST_BYTES", 0)
    monkeypatch.setattr(setjoin, "HOT_RANK", -100)
    monkeypatch.setattr(setjoin, "HOT_STEPS", -100)
    r = random.Random(6)
    base = [f"w{i}" for i in range(50)]
    rows = []
    for i in range(120):
        w = list(base)
        for _ in range(r.randint(0, 6)):
            w[r.randint(0, 49)] = f"e{r.randint(0, 9)}"
        rows.append((i, " ".join(w * (1 + (i % 40 == 0)))))
    assert rows_of(setjoin.jaccard_components(frame(spark, rows)), "doc_id", "n_shingles", "component_id") == brute.jaccard(rows)


@pytest.mark.parametrize("size", [16 << 20, 40])
def test_decontamination(spark, docs, table, empty, size):
    bench = spark.createDataFrame(items(docs), "item_id long, text string")
    got = decontaminate.decontaminate(table, bench, block_bytes=size)
    want = brute.contaminated(docs, items(docs))
    assert rows_of(got, "doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated") == want
    assert sorted(r["doc_id"] for r in decontaminate.drop_contaminated(table, bench, block_bytes=size).collect()) == [w[0] for w in want if not w[5]]
    assert decontaminate.decontaminate(empty, bench).count() == 0
    assert not any(r["contaminated"] for r in decontaminate.decontaminate(table, bench.limit(0)).collect())


def test_lines(spark, docs, table, empty, tmp_path):
    want = dict.fromkeys(brute.lines(docs))
    marked = lines.keep_bitmaps(table)
    assert marked.count() == len(docs)
    texts = {(r["doc_id"], r["text"] or "") for r in lines.dedup_lines(table).collect()}
    assert texts == set(brute.lines(docs, keep_text=True))
    path = str(tmp_path)
    table.write.parquet(f"{path}/documents.parquet")
    assert set(rows_of(registry.QUERIES["op7_line_dedup"](spark, path), "doc_id", "n_lines", "n_dropped", "kept_sha256")) == set(want)
    assert lines.keep_bitmaps(empty).count() == 0


def test_lines_of_texts_that_share_an_id(spark):
    common = "a line that is long enough to count and stands in many texts"
    unique = "the only text of its kind, under an id that another text has too"
    rows = [(i, f"{common}\nown {i}") for i in range(7)] + [(3, unique), (None, f"{common}\nno id")]
    got = sorted((tuple(r) for r in lines.dedup_lines(frame(spark, rows)).select("doc_id", "text").collect()), key=str)
    want = [(i, f"own {i}") for i in range(6)] + [(6, f"{common}\nown 6"), (3, unique), (None, f"{common}\nno id")]
    assert got == sorted(want, key=str)


def test_substrings(spark, docs, table, empty):
    got = substrings.dedup_substrings(table, bucket_bytes=4000)
    assert rows_of(got, "doc_id", "n_words", "n_removed", "kept_sha256") == brute.substrings(docs)
    assert substrings.dedup_substrings(empty).count() == 0


def test_runs_verify_and_compact():
    u = lambda *x: np.array(x, np.uint64)
    log = substrings.Runs()
    assert log.ingest(u(5, 5, 9), u(1, 2, 1), np.array([3, 4, 4])).tolist() == [3, 4, 4]
    # key 5 with check 3 is another window; 9 is known and not written again
    assert log.ingest(u(5, 9, 5), u(3, 1, 2), np.array([7, 8, 8])).tolist() == [7, 4, 4]
    assert [len(r[0]) for r in log.runs] == [3, 1]
    log.compact()
    assert [len(r[0]) for r in log.runs] == [3, 1]
    log.compact(float("inf"))
    assert [r.tolist() for r in log.runs[0]] == [[5, 5, 5, 9], [1, 2, 3, 1], [3, 4, 7, 4]]


@pytest.mark.parametrize("batches", [1, 3, 9])
def test_substrings_in_batches(spark, docs, table, batches):
    got = substrings.dedup_substrings(table, bucket_bytes=4000, batches=batches)
    assert rows_of(got, "doc_id", "n_words", "n_removed", "kept_sha256") == brute.substrings(docs)


def test_substring_log(spark, docs):
    unique = [d for i, d in enumerate(docs) if d not in docs[:i]]
    log, got = substrings.Log(spark), []
    for n, part in enumerate((unique[:40], unique[40:80], unique[80:])):
        got += rows_of(log.ingest(frame(spark, part)), "doc_id", "n_words", "n_removed", "kept_sha256")
        if n == 1:
            log.compact()
    assert sorted(got) == brute.substrings(unique)


def test_substring_log_compacts_again(spark, docs):
    unique = [d for i, d in enumerate(docs) if d not in docs[:i]][:45]
    log, got = substrings.Log(spark), []
    for low in (0, 15, 30):
        got += rows_of(log.ingest(frame(spark, unique[low : low + 15])), "doc_id", "n_words", "n_removed", "kept_sha256")
        log.compact()
    assert sorted(got) == brute.substrings(unique)


def test_rules(docs, table, empty):
    got = rules.quality_rules(table)
    assert rows_of(got, "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed") == brute.rules(docs)
    assert all(not (r["kept"] and r["base_failed"]) for r in got.collect())
    menus = [(900 + i, f"Home › News{i} › Sport » About\n{t}") for i, (_, t) in enumerate(docs) if t and i % 3 == 0]
    assert rows_of(rules.quality_rules(frame(table.sparkSession, docs + menus)), "doc_id", "kept", "lost_chars") == brute.kept(docs + menus)
    assert rules.quality_rules(empty).count() == 0


def test_rules_verdict(spark):
    good = "A plain sentence, with words enough to be kept here.\nAnother one follows it; nothing odd.\nAnd a third line ends the text."
    bad = "Home | News | Sport | About | Contact\nLOUD!! WORDS!! ARE!! HERE!! AND!! MORE!!\nplain words with no mark at all in the line of words"
    got = {r["doc_id"]: r["kept"] for r in rules.quality_rules(frame(spark, [(1, good), (2, bad)])).collect()}
    assert got == {1: True, 2: False}


def test_scoring(docs, table, empty):
    got = sorted(scoring.score_texts(table, ~registry_held_out()).collect(), key=lambda r: (r["doc_id"], r["n_tokens"]))
    for r, (d, n, known, total, base) in zip(got, brute.unigrams(docs), strict=True):
        assert (r["doc_id"], r["n_tokens"], r["n_known"], r["train_tokens"]) == (d, n, known, total)
        assert abs(r["base_score"] - base) < 1e-6 * max(1, abs(base)) and r["score"] < 0
    assert scoring.score_texts(empty, ~registry_held_out()).count() == 0


def registry_held_out():
    from arbora.llm.frames import held_out

    return held_out(0, 10)


def test_scoring_beats_unigrams(spark):
    rows = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    got = scoring.score_texts(rows, ~registry_held_out()).where(registry_held_out()).groupBy().sum("score", "base_score").first()
    assert got[0] > got[1]


def test_scoring_trains_on_all_documents(spark, table, monkeypatch):
    clustered, stepped = [], []
    learn, step = scoring.learn_classes, scoring.gradient_round
    ids = lambda df: [r[0] for r in df.select("doc_id").collect()]
    monkeypatch.setattr(scoring, "learn_classes", lambda df: (clustered.extend(ids(df)), learn(df))[1])
    monkeypatch.setattr(scoring, "gradient_round", lambda df, *rest: (stepped.extend(ids(df)), step(df, *rest))[1])
    scoring.train(table)
    assert sorted(clustered) == sorted(stepped) == sorted(ids(table))


def test_packing(docs, table, empty):
    from tokenizers import Tokenizer

    path = packing.default_tokenizer()
    tokenizer = Tokenizer.from_file(path)
    got = packing.pack_documents(table, path).collect()
    want = {}
    for d, t in docs:
        want[d] = tokenizer.encode(t or "", add_special_tokens=False).ids + [1]
    windows, pieces = {}, {}
    for r in got:
        ids = want[r["doc_id"]]
        part = ids[r["start"] : r["start"] + r["length"]]
        assert r["doc_tokens"] == len(ids) and len(part) == r["length"] > 0
        assert r["ids_crc32"] == zlib.crc32(np.array(part, "<u4").tobytes())
        windows.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
        pieces[r["doc_id"]] = pieces.get(r["doc_id"], 0) + r["length"]
    for w in windows.values():
        at = 0
        for offset, length in sorted(w):
            assert offset == at
            at += length
        assert at <= 2048
    for d in want:
        assert pieces[d] == len(want[d]) * sum(x == d for x, _ in docs)
    assert packing.pack_documents(empty, path).count() == 0


def test_packing_pads_little():
    r = random.Random(5)
    docs = [(i, np.ones(r.randint(1, 6000), np.uint32)) for i in range(1500)]
    rows = list(packing.pack_ids(docs))
    n = len({x[5] for x in rows})
    assert 1 - sum(x[2] for x in rows) / (2048 * n) < 0.01


def test_differencing():
    parts = packing.differencing([8, 7, 6, 5, 4], 2)
    assert sorted(sum([8, 7, 6, 5, 4][i] for i in p) for p in parts) == [14, 16]


def test_odd_tokens():
    e = packing.encoder(packing.default_tokenizer(), 1)
    odd = ["I'll's don't <|endoftext|> x<|startoftext|>y 12ab３４ ÀÉ ſK İstanbul ᲀ é a​b \x1cq ©®­x", "", None, "\x85a\xa0b", "'re'LL ''s 日本語 ΣΑΣ", "a" * 5000, "ŉ ŀ Ǆ"]
    ids, at = e.encode(pa.array(odd))
    for i, t in enumerate(odd):
        assert ids[at[i] : at[i + 1]].tolist() == e.tokenizer.encode(t or "", add_special_tokens=False).ids + [1]


def test_language(spark, table, empty):
    real = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    from arbora.llm.frames import fold

    model = language.fit_language(real, fold("doc_id", 3) != 1)
    joined = language.identify(real, model).join(real.select("doc_id", "lang"), "doc_id").where(fold("doc_id", 3) == 1)
    assert joined.where("lang_pred = lang").count() >= 0.97 * joined.count()
    got = {r["doc_id"]: r for r in language.identify(table, model).collect()}
    assert all(got[i]["lang_pred"] == "und" and got[i]["score"] == 0 for i in (70, 71, 72))
    assert all(0 <= r["score"] <= 1 for r in got.values())
    assert language.identify(empty, model).count() == 0
    nothing = language.fit([])
    assert {r["lang_pred"] for r in language.identify(table, nothing).collect()} == {"und"}


def test_language_spans_and_viterbi():
    rows = [("the cat and the dog of the house " * 20, "en"), ("der hund und die katze auf dem haus " * 20, "de")]
    model = language.fit(rows, penalty=6.0)
    names, _, spans = language.predict(pa.array(["the cat and the dog of the house der hund und die katze auf dem haus und der hund"]), model)
    assert [s[2] for s in spans[0]] == ["en", "de"] and names == ["de"]
    r = np.random.default_rng(1)
    for _ in range(200):
        s = r.normal(size=(r.integers(1, 9), 3)) * 3
        best, sure = language.constant(s, np.array([0, len(s)]), 2.0)
        path = language.viterbi(s, 2.0)
        value = lambda p: s[np.arange(len(s)), p].sum() - 2.0 * (np.diff(p) != 0).sum()
        import itertools

        top = max(value(np.array(p)) for p in itertools.product(range(3), repeat=len(s))) if len(s) < 7 else value(path)
        assert abs(value(path) - top) < 1e-9
        if sure[0]:
            assert abs(value(np.full(len(s), best[0])) - value(path)) < 1e-9


def test_language_two_others_beat_one():
    s = np.array([[10.0, -30.0, 0.0], [-30.0, 10.0, 0.0]])  # the third gains 0, the first two 20 less one switch
    best, sure = language.constant(s, np.array([0, 2]), 12.0)
    assert best[0] == 2 and not sure[0] and language.viterbi(s, 12.0).tolist() == [0, 1]
    r = np.random.default_rng(2)
    for _ in range(500):
        s = r.normal(size=(r.integers(1, 6), 3)) * 3
        best, sure = language.constant(s, np.array([0, len(s)]), 4.0)
        path = language.viterbi(s, 4.0)
        value = s[np.arange(len(s)), path].sum() - 4.0 * (np.diff(path) != 0).sum()
        assert not sure[0] or abs(s[:, best[0]].sum() - value) < 1e-9


def test_quality(spark, table, empty):
    real, labels = (spark.read.parquet(f"/root/testdata/sf0.001/{x}.parquet") for x in ("documents", "labels"))
    model = quality.fit_quality(real, labels)
    from arbora.llm.frames import held_out

    joined = quality.score_documents(real, model, "p").join(labels, "doc_id").where(held_out(0, 5))
    rows = joined.select("p", "quality").collect()
    assert sum((r["p"] >= 0.3) == (r["quality"] == 1) for r in rows) >= 0.9 * len(rows)
    got = quality.score_documents(table, model, "p")
    assert all(0 <= r["p"] <= 1 for r in got.collect()) and got.columns == [*table.columns, "p"]
    assert quality.score_documents(empty, model, "p").count() == 0
    assert set(quality.keep_good(table, labels.limit(0)).columns) == set(table.columns)


def test_words_and_hashes():
    rows = ["", None, " a  bb\tccc\x0bd ", "é\n\nü", "x"]
    w = T.find_words(*T.buffer(pa.array(rows)))
    assert w.counts.tolist() == [0, 0, 4, 2, 1]
    assert len(set(w.hash.tolist())) == 7 and int(w.hash[1]) == T.hash_word(b"bb")
    long = T.find_words(*T.buffer(pa.array(["ab " * 400_000])))
    assert len(set(long.hash.tolist())) == 1 and len(long.hash) == 400_000
    g = T.grams(T.find_words(*T.buffer(pa.array(["a b c d a b c"]))).hash, 3)
    assert g[0] == g[4] != g[1]
    assert T.valid(np.array([0, 3, 3, 5]), 2).tolist() == [0, 1, 3]
