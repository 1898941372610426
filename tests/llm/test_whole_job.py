"""Cases in which a query once did less than its whole job."""

import random

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from modelsweep.llm import decontamination, exact_dedup, kneser_ney, language_id, near_dup, packing, secret_grammar, suffix_dedup, token_store, tokens

from .conftest import words

COLUMNS = "doc_id long, text string"


def test_op10_looped_passages_are_met(spark):
    """Set Jaccard is 0.96, but one passage stands 1,000 times in the second text."""
    rng = random.Random(11)
    texts = []
    for i in range(12):
        own = [f"{w}{i}" for w in words(rng, 104)]
        texts += [" ".join(own), " ".join(own + own[-20:] * 1000)]
    docs = spark.createDataFrame(list(enumerate(texts)), COLUMNS)
    got = {r["doc_id"]: (r["class_id"], r["class_size"]) for r in near_dup.label(near_dup.sketches(docs)).collect()}
    assert got == {k: (k - k % 2, 2) for k in range(24)}


def test_op6_short_items_and_scripts_without_spaces(spark, empty):
    passage = "昔々あるところにお爺さんとお婆さんがいました"
    items = [(1, "forty two"), (2, "a b c d e"), (3, passage), (4, "กขค"), (5, "lone"), (6, "never there"), (7, "")]
    texts = ["so: forty  Two it is", "forty and two", "x a b q d e y", "x a b q c q d", f"前{passage[:9]}x{passage[10:]}後", "ไกขคง", "alone lonely", "LONE", "b c d e"]
    docs = spark.createDataFrame(list(enumerate(texts)), COLUMNS)
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = {(r["doc_id"], r["item_id"], r["edits"]): texts[r["doc_id"]][r["start"] : r["end"]] for r in decontamination.find(docs, bench).collect()}
    assert got == {(0, 1, 0): "forty  Two", (2, 2, 1): "a b q d e", (4, 3, 1): f"{passage[:9]}x{passage[10:]}", (5, 4, 0): "กขค", (7, 5, 0): "LONE", (8, 2, 1): "b c d e"}
    assert sorted(r["doc_id"] for r in decontamination.clean(docs, bench).collect()) == [1, 3, 6]


@pytest.mark.parametrize("n", range(1, 6))
def test_op6_short_items_equal_brute_force(n):
    rng = np.random.default_rng(n)
    for _ in range(80):
        item, text = (" ".join(rng.choice(list("abc"), k)) for k in (n, rng.integers(0, 12)))
        data = np.frombuffer(text.encode(), np.uint8)
        h = decontamination.units(data, np.array([0, len(data)]))[2]
        own = decontamination.units(np.frombuffer(item.encode(), np.uint8), np.array([0, len(item)]))[2]
        best = decontamination.semi_global(own, h)[0]
        got = decontamination.Items([(1, item)]).matches(h)
        assert [m[2] for m in got] == ([best] if best <= decontamination.allowed(n) and len(h) else [])


def test_op5_bare_credentials_of_a_labelled_format_are_scored(spark):
    """Short, only letters, dotted, or beside a base span: whatever labelled values look like is found without a label."""
    rng = random.Random(2)
    some = lambda signs, n: "".join(rng.choices(signs, k=n))
    shapes = [lambda: some("qrstuvwxyz", 9), lambda: some("0123456789", 10), lambda: some("GHIJKLMNOP", 4) + "." + some("0123456789", 4)]
    texts = [f"token={shapes[i % 3]()} end" for i in range(300)]
    wanted = [shapes[i % 3]() for i in range(30)]
    texts += [f"see {w} here" for w in wanted]
    beside = "0123456789abcdef" * 2 + "Z" + shapes[1]()
    texts += [beside, "zzzzzzz ordinary++text =x"]
    docs = spark.createDataFrame(list(enumerate(texts)), COLUMNS)
    got = {r["doc_id"]: [(s["kind"], texts[r["doc_id"]][s["start"] : s["end"]]) for s in r["spans"]] for r in secret_grammar.secrets(docs).collect()}
    found = sum(got[300 + i] == [("like_assign", w)] for i, w in enumerate(wanted))
    assert found == 30
    assert got[330][0] == ("hex", beside[:32])
    assert got[331] == []


def test_op5_candidates_are_all_longest_runs_outside_base_spans():
    text = "a.b-c=d/e abcdefgh 12345678 1234567 é" + "x" * 9 + "é my_password=hunter2hunter2 " + "0123456789abcdef" * 2 + "TAILTAIL9"
    base = secret_grammar.base_spans(text)
    assert [v for _, _, v in secret_grammar.candidates(text, base)] == ["a.b-c=d/e", "abcdefgh", "12345678", "x" * 9, "TAILTAIL9"]


@pytest.mark.parametrize("text", ["a", "to be", "one two three four five six seven eight"])
def test_op4_short_texts_fill_their_sequences(spark, text):
    docs = spark.createDataFrame([(i, text) for i in range(9000)], COLUMNS)
    got = packing.pack(docs).select("sequence_id", "length").collect()
    tokens = sum(r["length"] for r in got)
    assert len(got) == 9000
    assert len({r["sequence_id"] for r in got}) <= -(-tokens // 2000) + 1


def test_op5_precision_and_recall_on_planted_formats(spark):
    """Credentials of three labelled formats, altered and bare, among ordinary words and numbers."""
    rng = random.Random(12)
    some = lambda signs, n: "".join(rng.choices(signs, k=n))
    formats = [lambda: "sk-" + some("0123456789abcdef", 24), lambda: some("ABCDEFGHIJKLMNOPQRSTUVWXYZ", 4) + some("0123456789", 8) + "==", lambda: "AKIA" + some("ABCDEFGHIJKLMNOP234567", 16)]
    texts = [f"api_key: {formats[i % 2]()} end" if i % 3 else f"id {formats[2]()} end" for i in range(600)]
    secrets = [formats[i % 2]() for i in range(100)]
    texts += [f"here {s} it is" for s in secrets]
    ordinary = ["".join(rng.choices("the of ing er an th ed on re st ha".split(), k=5)) for _ in range(300)] + [some("0123456789", 9) for _ in range(50)] + [f"2024-0{k}-1{k}T10.20" for k in range(1, 9)]
    texts += [f"so {w} goes" for w in ordinary]
    docs = spark.createDataFrame(list(enumerate(texts)), COLUMNS)
    added = {r["doc_id"]: [texts[r["doc_id"]][s["start"] : s["end"]] for s in r["spans"] if s["kind"].startswith("like_")] for r in secret_grammar.secrets(docs).collect()}
    hits = sum(added[600 + i] == [s] for i, s in enumerate(secrets))
    wrong = sum(len(added[700 + i]) for i in range(len(ordinary)))
    assert hits >= 0.9 * len(secrets)
    assert wrong <= 0.02 * len(ordinary)


def test_op10_recall_on_five_thousand_documents(spark):
    """Pairs of set Jaccard 0.8 to 0.95; a third of the texts repeat a passage, which changes their weights but not their sets."""
    rng = random.Random(21)
    texts, close = [], 0
    for i in range(2500):
        own = [f"{w}{i}" for w in words(rng, 130)]
        other = list(own)
        for at in rng.sample(range(8, 122), rng.choice([1, 2])):
            other[at] = f"changed{at}"
        if i % 3 == 0:
            other += other[-30:] * rng.randint(1, 40)
        texts += [" ".join(own), " ".join(other)]
        sets = [{tuple(w[k : k + 5]) for k in range(len(w) - 4)} for w in (own, other)]
        close += len(sets[0] & sets[1]) >= 0.8 * len(sets[0] | sets[1])
    docs = spark.createDataFrame(list(enumerate(texts)), COLUMNS)
    got = near_dup.label(near_dup.sketches(docs)).where("class_size = 2 AND class_id < doc_id").select("doc_id", "class_id").collect()
    assert all(r["class_id"] == r["doc_id"] - 1 and r["doc_id"] % 2 for r in got)
    assert close >= 2000 and len(got) <= close
    assert len(got) >= 0.99 * close


def test_op10_a_hot_band_and_a_large_cluster_lose_nothing(spark, monkeypatch):
    """Two far groups of copies bridged by one text; blocks are small, so that links between blocks are needed."""
    rng = random.Random(8)
    base = words(rng, 200)
    texts = [" ".join(base[: 200 - i % 7] + [f"tail{i}"]) for i in range(150)]
    docs = spark.createDataFrame([*enumerate(texts), (999, "something else altogether than those")], COLUMNS)
    monkeypatch.setattr(near_dup, "BLOCK_BYTES", 6000)
    monkeypatch.setattr(near_dup, "HUBS", 1)
    got = {r["doc_id"]: r["class_id"] for r in near_dup.label(near_dup.sketches(docs)).collect()}
    assert got == {**dict.fromkeys(range(150), 0), 999: 999}


def test_op6_blocks_of_items_find_the_same(spark, docs, sf_dir, monkeypatch):
    bench = spark.read.parquet(f"{sf_dir}/benchmark.parquet")
    one = sorted(map(str, decontamination.find(docs, bench).collect()))
    monkeypatch.setattr(decontamination, "BLOCK", 2)
    assert sorted(map(str, decontamination.find(docs, bench).collect())) == one and one


def test_op8_rounds_give_the_same(spark, docs, monkeypatch):
    one = sorted(map(str, exact_dedup.exact_groups(docs).collect()))
    monkeypatch.setattr(exact_dedup, "MAX_BITS_LOG2", 7)
    assert sorted(map(str, exact_dedup.exact_groups(docs).collect())) == one


def test_op1_a_hot_id_and_equal_rows_spread_over_shards(spark, tmp_path):
    texts = [("same text under one id " * 3) if i % 2 else f"text {i} of the hot id" for i in range(400)]
    docs = spark.createDataFrame([(5 if i < 300 else i, t) for i, t in enumerate(texts)], COLUMNS).repartition(6)
    uri = f"file://{tmp_path}/store"
    shards = token_store.write(docs, uri, tokens.public_path())
    assert max(r["rows"] for r in shards.collect()) < 300
    found = token_store.lookup(spark.createDataFrame([(5,), (399,)], "doc_id long"), uri, shards).groupBy("doc_id").count().collect()
    assert {r["doc_id"]: r["count"] for r in found} == {5: 300, 399: 1}
    assert token_store.digests(spark, uri, shards, False).count() == 400


@pytest.mark.parametrize("stage", ["language", "near", "decontaminate", "pack", "suffix", "secrets", "lm"])
def test_a_text_of_50_mb_in_every_stage(spark, stage, items, tmp_path):
    """One very long text beside short ones (a tenth of that where each byte is sorted or looked up): arrays are made slice by slice."""
    size = 5_000_000 if stage in ("suffix", "secrets", "lm") else 50_000_000
    rng = random.Random(4)
    page = " ".join(words(rng, 40_000))
    long = (page + " ") * (size // len(page))
    docs = spark.createDataFrame([(i, " ".join(words(rng, 60)), "en") for i in range(8)], "doc_id long, text string, lang string")
    docs = docs.unionByName(docs.where("doc_id = 0").select((docs["doc_id"] + 100).alias("doc_id"), F.repeat(F.lit(page + " "), size // len(page)).alias("text"), "lang"))
    if stage == "language":
        assert language_id.keep_known(docs).where("doc_id = 100").count() == 1
    elif stage == "near":
        assert near_dup.keep_one(docs).count() == 9
    elif stage == "decontaminate":
        bench = spark.createDataFrame([(1, " ".join(page.split()[100:130]))], "item_id long, text string")
        assert sorted(r["doc_id"] for r in decontamination.clean(docs, bench).select("doc_id").collect()) == list(range(8))
    elif stage == "pack":
        own = packing.pack(docs).where("doc_id = 100").agg(F.sum("length"), F.max("doc_tokens")).first()
        assert own[0] == own[1] > 5_000_000
    elif stage == "suffix":
        row = suffix_dedup.remove_repeats(docs).where("doc_id = 100").first()
        assert row["n_bytes"] == len(long) and row["n_removed"] == len(long) - len(page) - 1 and row["n_spans"] == 1
    elif stage == "secrets":
        assert secret_grammar.secrets(docs).where("doc_id = 100").first()["spans"] == []
    else:
        model = kneser_ney.train(docs, f"file://{tmp_path}/lm")
        assert kneser_ney.score(docs, model).where("doc_id = 100").first()["n_tokens"] == len(long.split()) + 1


def test_op7_scoring_looks_each_distinct_word_up_once_and_finds_what_is_there(spark, tmp_path, monkeypatch):
    docs = spark.createDataFrame([(i, " ".join(f"w{j * j % (i + 2)}" for j in range(40))) for i in range(30)], "doc_id long, text string")
    scorer, asked, table = kneser_ney.Scorer(kneser_ney.train(docs, str(tmp_path / "model"))), [], kneser_ney.Words.table
    monkeypatch.setattr(kneser_ney.Words, "table", lambda self, numbers, kinds, cache: (asked.append(len(numbers)), table(self, numbers, kinds, cache))[1])
    text = pa.array(["w0 w1 w0 w0 never w1 w0", "w1 w1"])
    (_, n, h, doc), = kneser_ney._texts(pa.RecordBatch.from_arrays([text], names=["text"]))
    stats = scorer.look(h, doc, n)[3]
    assert asked[0] == 2 and stats.shape == (6, 11)
    assert (stats[0] == 0).tolist() == [w == "never" for w in "w0 w1 w0 w0 never w1 w0 . w1 w1 .".split()]
    rng = np.random.default_rng(3)
    for size in (1, 2, 31, 5000):
        h = np.unique(np.concatenate([rng.integers(0, 1 << 64, size, np.uint64), (rng.integers(0, 1 << 32, size, np.uint64) << np.uint64(20)) | np.uint64(3 << 60)]))
        kneser_ney._write_table(str(tmp_path / f"t{size}"), h, [np.arange(len(h))])
        t = kneser_ney._Table(str(tmp_path / f"t{size}"))
        ask = np.concatenate([h, rng.integers(0, 1 << 64, 1000, np.uint64)])
        rows = t.find(ask)
        want = {(int(x >> np.uint64(64 - t.bits)), int((x << np.uint64(t.bits)) >> np.uint64(32))) for x in h}
        assert (rows >= 0).tolist() == [(int(x >> np.uint64(64 - t.bits)), int((x << np.uint64(t.bits)) >> np.uint64(32))) in want for x in ask]
        assert (t.rest[rows[: len(h)]] == ((h << np.uint64(t.bits)) >> np.uint64(32))).all()


def test_op5_learns_from_every_labelled_value(spark):
    """A format that only one in a thousand labelled values has is known, and each value is counted in the automaton."""
    rng = random.Random(4)
    some = lambda signs, n: "".join(rng.choices(signs, k=n))
    values = sorted({some("0123456789", 12) for _ in range(2996)} | {"/".join(some("GHIJKL", 3) for _ in range(4)) for _ in range(3)})
    table = spark.createDataFrame([(0, v) for v in values] * 2, "kind int, value string")
    (kind, (automaton, limit)), = secret_grammar.learn(table).items()
    assert kind == "assign" and automaton.seen[0] >= len(values) and sum(automaton.ends) == len(values)
    assert automaton.by[0]["F"] >= 1 or automaton.by[0]["Z"] >= 1
    assert all(automaton.score(v) > -secret_grammar.STRANGE / 2 for v in values)
    assert sum(automaton.score(v) < limit for v in values) <= secret_grammar.LIMIT * len(values)
