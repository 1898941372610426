"""Every query against a brute-force version on awkward documents, and on empty tables."""

import functools
import hashlib
import math
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from modelsweep.llm import decontamination, kneser_ney, language_id, near_dup, suffix_dedup, token_store, tokens, warc
from modelsweep.llm.queries import QUERIES

LOW = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def split(text):
    return re.findall(r"[^ \t-\r]+", (text or "").translate(LOW))


@pytest.mark.parametrize("name", sorted(QUERIES))
def test_empty_tables(spark, empty_dir, name):
    assert QUERIES[name](spark, empty_dir).count() == 0


@pytest.fixture(scope="module")
def ids(rows):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(tokens.public_path())
    return [np.array(t.encode(r[1] or "", add_special_tokens=False).ids + [1], "<u4") for r in rows]


def test_op1(spark, sf_dir, rows, ids):
    got = sorted(QUERIES["op1_token_store"](spark, sf_dir).collect(), key=lambda r: r["start"])
    assert [r["doc_id"] for r in got] == sorted((r[0] for r in rows), key=lambda x: (x is not None, x))
    at = 0
    for r in got:
        assert r["start"] == at
        at += r["n_tokens"]
    want = Counter((r[0], len(x), zlib.crc32(x.tobytes())) for r, x in zip(rows, ids))
    assert Counter((r["doc_id"], r["n_tokens"], r["ids_crc32"]) for r in got) == want


def test_op1_keyed_lookup(spark, docs, rows, ids, tmp_path):
    uri = f"file://{tmp_path}/store"
    shards = token_store.write(docs, uri, tokens.public_path())
    keys = spark.createDataFrame([(1,), (7,), (13,), (10**12,)], "doc_id long")
    got = Counter((r["doc_id"], tuple(r["ids"])) for r in token_store.lookup(keys, uri, shards).collect())
    assert got == Counter((r[0], tuple(x.tolist())) for r, x in zip(rows, ids) if r[0] in (1, 7, 13))


def test_op2(spark, sf_dir, rows):
    got = QUERIES["op2_language_id"](spark, sf_dir).collect()
    assert len(got) == len(rows)
    texts = defaultdict(set)
    for r in rows:
        texts[r[0]].add(r[1])
    for r in got:
        assert 0 <= r["score"] <= 1
        if r["doc_id"] is not None:
            assert r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1)
        if len(texts[r["doc_id"]]) == 1:
            t = next(iter(texts[r["doc_id"]]))
            assert (r["lang_pred"] == "und") == (not any(map(str.isalpha, t or "")))
    lang = {r[0]: r[2] for r in rows[:40] if len(r[1].split()) > 20}
    assert np.mean([lang[r["doc_id"]] == r["lang_pred"] for r in got if lang.get(r["doc_id"])]) > 0.95


def test_op2_equals_brute_force(spark, docs, rows):
    """The fitted centroids, asked by plain counting of every text's n-grams."""
    model = language_id.fit(docs)
    assert model.names == sorted({r[2] for r in rows if r[2]})
    table = language_id._LETTER
    want = []
    for r in rows:
        x = [int(table[c]) for c in (r[1] or "").encode()]
        tf = Counter()
        for width in (2, 3):
            for i in range(len(x) - width + 1):
                gram = x[i : i + width]
                if gram[-2:] != [32, 32]:
                    tf[(int.from_bytes(bytes(gram), "big") * 0x9E3779B1 % 2**32) >> (32 - language_id.DIM_LOG2)] += 1
        v = {k: math.log1p(n) * float(model.idf[k]) for k, n in tf.items()}
        norm = math.sqrt(sum(a * a for a in v.values())) or 1
        cos = [sum(a / norm * float(c[k]) for k, a in v.items()) for c in model.centroids]
        ok = any(map(str.isalpha, r[1] or ""))
        best = int(np.argmax(cos))
        want.append((str(r[0]), model.names[model.of[best]] if ok else "und", round(min(1, max(0, cos[best])), 4) if ok else 0.0))
    got = [(str(r["doc_id"]), r["lang_pred"], r["score"]) for r in language_id.predict(docs, model).collect()]
    for a, b in zip(sorted(got), sorted(want)):
        assert a[:2] == b[:2] and abs(a[2] - b[2]) < 2e-4


def test_op2_rejects_noise_and_strange_languages(spark):
    rng = random.Random(6)
    parts = {"en": "the of ing er an th ed on re st ha and to".split(), "fr": "eau les que ion ère oi ai ch en de ou la".split()}
    text = lambda p, n: " ".join("".join(rng.choices(p, k=rng.randint(1, 4))) for _ in range(n))
    rows = [(i, text(parts[k], rng.choice([4, 10, 40, 200])), k) for i, k in enumerate(["en", "fr"] * 300)]
    noise = ["".join(rng.choices("abcdefghijklmnopqrstuvwxyz ", k=n)) for n in (60, 200, 1000) for _ in range(40)]
    strange = [text("kų żó ły wz szc prz źd".split(), n) for n in (10, 40) for _ in range(40)]
    all_rows = rows + [(10**6 + i, t, None) for i, t in enumerate(noise + strange)] + [(2 * 10**6, text(["ukko", "yö", "äly"], 90), "rare")]
    docs = spark.createDataFrame(all_rows, "doc_id long, text string, lang string")
    model = language_id.fit(docs)
    assert model.names == ["en", "fr", "rare"] or zlib.crc32(b"2000000") % 3 == 1
    gone = {r["doc_id"] for r in language_id.predict(docs, model).where("rejected").collect()}
    assert not gone & {r[0] for r in rows}
    assert len(gone & set(range(10**6, 10**6 + len(noise)))) > 0.9 * len(noise)
    assert len(gone & set(range(10**6 + len(noise), 10**6 + len(noise + strange)))) > 0.9 * len(strange)
    assert {r["doc_id"] for r in language_id.keep_known(docs).collect()} == {r[0] for r in all_rows} - gone


@pytest.mark.parametrize(("salt_rows", "fan"), [(2048, 1024), (2, 2)])
def test_op3(spark, sf_dir, rows, salt_rows, fan, monkeypatch):
    monkeypatch.setattr(suffix_dedup, "FAN", fan)
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    got = Counter(tuple(r) for r in suffix_dedup.remove_repeats(docs, salt_rows=salt_rows).collect())
    order = sorted(rows, key=lambda r: (-(2**70) if r[0] is None else r[0], hashlib.sha256((r[1] or "").encode()).digest()))
    seen, want = set(), Counter()
    for r in order:
        b = (r[1] or "").encode()
        gone = bytearray(len(b))
        for i in range(len(b) - 99):
            if b[i : i + 100] in seen:
                gone[i : i + 100] = b"\1" * 100
            seen.add(b[i : i + 100])
        kept = bytes(x for x, g in zip(b, gone) if not g)
        spans = sum(g and (not i or not gone[i - 1]) for i, g in enumerate(gone))
        want[(r[0], len(b), sum(gone), spans, hashlib.sha256(kept).hexdigest())] += 1
    assert got == want


def test_op4(spark, sf_dir, rows, ids):
    got = [r.asDict() for r in QUERIES["op4_harmonic_packing"](spark, sf_dir).collect()]
    assert sum(r["length"] for r in got) == sum(map(len, ids))
    pieces = Counter((r["doc_id"], r["start"], r["length"], r["ids_crc32"], r["doc_tokens"]) for r in got)
    from modelsweep.llm.packing import cut

    want = Counter()
    for r, x in zip(rows, ids):
        at = 0
        for n in cut(len(x)):
            want[(r[0], at, n, zlib.crc32(x[at : at + n].tobytes()), len(x))] += 1
            at += n
        assert at == len(x)
    assert pieces == want
    by = defaultdict(list)
    for r in got:
        by[r["sequence_id"]].append((r["offset"], r["length"]))
    for parts in by.values():
        at = 0
        for offset, n in sorted(parts):
            assert offset == at
            at += n
        assert at <= 2048


def test_op5(spark, sf_dir, rows):
    found = QUERIES["op5_secret_scan"](spark, sf_dir).collect()
    got = Counter((r["doc_id"], r["n_assign"], r["n_access"], r["n_hex"], r["base_sha256"]) for r in found)
    for r in found:
        spans = [x.split(":") for x in r["spans"].split(",")] if r["spans"] else []
        assert len(spans) == len(r["scores"].split(",") if r["scores"] else [])
        own = ",".join(":".join((k, a, b)) for k, a, b in spans if not k.startswith("like_"))
        assert hashlib.sha256(own.encode()).hexdigest() == r["base_sha256"]
        assert {k for k, *_ in spans} <= {"assign", "access", "hex", "like_assign", "like_access", "like_hex"}
        assert [int(a) for _, a, _ in spans] == sorted(int(a) for _, a, _ in spans)
    either = lambda w: "".join(f"[{c.upper()}{c}]" if c.isalpha() else c for c in w)
    kinds = [("assign", re.compile("(" + "|".join(map(either, ("password", "passwd", "secret", "token"))) + "|" + either("api") + "_?" + either("key") + r""")["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""), 2, 8), ("access", re.compile("AKIA[A-Z0-9]+"), 0, 16), ("hex", re.compile("[0-9a-f]+"), 0, 32)]
    want = Counter()
    for r in rows:
        spans = sorted((m.start(), k, m.end()) for k, (_, p, g, least) in enumerate(kinds) for m in p.finditer(r[1] or "") if len(m[g]) >= least)
        n = Counter(k for _, k, _ in spans)
        want[(r[0], n[0], n[1], n[2], hashlib.sha256(",".join(f"{kinds[k][0]}:{a}:{b}" for a, k, b in spans).encode()).hexdigest())] += 1
    assert got == want


def test_op6(spark, sf_dir, rows, items):
    got = {(r["doc_id"], r["item_id"]) for r in QUERIES["op6_decontamination"](spark, sf_dir).collect()}
    want = set()
    for d, t, *_ in rows:
        text = np.array([hash(w) for w in split(t)], np.int64)
        for i, x in items:
            w = np.array([hash(v) for v in split(x)], np.int64)
            if len(w) >= decontamination.LEAST and len(text) and decontamination.semi_global(w, text)[0] <= decontamination.allowed(len(w)):
                want.add((d, i))
    assert got == want


def edit_distance(item, text):
    row = [0] * (len(text) + 1)
    for i, w in enumerate(item, 1):
        new = [i]
        for j, v in enumerate(text, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (w != v)))
        row = new
    return min(row)


def test_op6_edit_distance_is_exact():
    rng = np.random.default_rng(1)
    for _ in range(60):
        item, text = rng.integers(0, 4, rng.integers(1, 9)), rng.integers(0, 4, rng.integers(0, 25))
        e, a, b = decontamination.semi_global(item, text)
        assert e == edit_distance(item.tolist(), text.tolist())
        assert edit_distance(item.tolist(), text[a:b].tolist()) == e


def test_op6_recall_at_the_limit(items):
    rng = np.random.default_rng(2)
    search = decontamination.Items([(i, t) for i, t in items if t])
    filler = "alpha beta gamma delta epsilon".split()
    tried = hit = 0
    for i, t in items[:5]:
        for _ in range(12):
            w = t.split()
            for _ in range(decontamination.allowed(len(w))):
                p, kind = int(rng.integers(len(w))), int(rng.integers(3))
                w[p : p + (kind != 1)] = [] if kind == 0 else [str(rng.choice(filler))]
            raw = " ".join(filler * 5 + w + filler * 5).encode()
            _, _, h = decontamination.words(np.frombuffer(raw, np.uint8), np.array([0, len(raw)]))
            tried += 1
            hit += any(m[0] == i for m in search.matches(h))
    assert hit >= 0.95 * tried


@pytest.mark.parametrize(("order", "fan", "salt"), [(2, 1024, 10**6), (3, 1024, 10**6), (3, 2, 5), (4, 2, 3)])
def test_op7(spark, sf_dir, rows, order, fan, salt, monkeypatch):
    for name, value in (("FAN", fan), ("SALT_TOKENS", salt), ("FILE_GRAMS", 20_000 if fan == 2 else 2_000_000)):
        monkeypatch.setattr(kneser_ney, name, value)
    train = [r for r in rows if r[0] is None or zlib.crc32(str(r[0]).encode()) % 10]
    begin = ("begin",)
    count, highest = Counter(), Counter()
    for r in train:
        x = [*split(r[1]), None]
        count.update(x)
        padded = [begin] * (order - 1) + x
        highest.update(tuple(padded[i : i + order]) for i in range(len(x)))
    n, v = sum(count.values()), len(count)
    counts = {order: highest}
    for k in range(order - 1, 0, -1):
        counts[k] = Counter(g[1:] for g in counts[k + 1])
    of = lambda c: [sum(x == k for x in c.values()) for k in (1, 2, 3, 4)]
    d = {k: kneser_ney.discounts(*of(c)) for k, c in counts.items()}
    follow = {k: defaultdict(list) for k in counts}
    for k, c in counts.items():
        for g, m in c.items():
            follow[k][g[:-1]].append(m)
    mass = sum(counts[1].values())
    left = sum(d[1][min(x, 3)] for x in counts[1].values())

    @functools.lru_cache(None)
    def gamma(k, ctx):
        own = follow[k].get(ctx)
        return (sum(own), sum(d[k][min(x, 3)] for x in own)) if own else (0, 0.0)

    def probability(ctx, w):
        b = counts[1].get((w,), 0)
        p = (max(b - d[1][min(b, 3)], 0) + left / (v + 1)) / mass
        for k in range(2, order + 1):
            own = ctx[len(ctx) - k + 1 :]
            total, keep = gamma(k, own)
            if total:
                c = counts[k].get((*own, w), 0)
                p = max(c - d[k][min(c, 3)], 0) / total + keep / total * p
        return p

    contexts = [(begin,) * (order - 1), ("the",) * (order - 1), ("never seen",) * (order - 1)]
    for ctx in contexts:
        assert abs(sum(probability(ctx, w) for w in count) + probability(ctx, "unknown word") - 1) < 1e-9
    want = []
    for r in rows:
        x = [*split(r[1]), None]
        padded = [begin] * (order - 1) + x
        base = sum(math.log10((count.get(w, 0) + 0.1) / (n + 0.1 * (v + 1))) for w in x)
        own = sum(math.log10(probability(tuple(padded[i : i + order - 1]), w)) for i, w in enumerate(x))
        want.append((str(r[0]), len(x), sum(w in count for w in x), round(base, 6), round(own, 6)))
    got = kneser_ney.op7_lm_scores(spark, sf_dir, order).collect()
    assert {r["train_tokens"] for r in got} == {n}
    for a, b in zip(sorted((str(r["doc_id"]), r["n_tokens"], r["n_known"], round(r["base_score"], 6), round(r["score"], 6)) for r in got), sorted(want)):
        assert a[:3] == b[:3]
        assert np.allclose(a[3:], b[3:], atol=1e-4)


def test_op8(spark, sf_dir, rows):
    got = [r.asDict() for r in QUERIES["op8_exact_dedup"](spark, sf_dir).collect()]
    groups = defaultdict(list)
    for r in rows:
        groups[hashlib.sha256((r[1] or "").translate(LOW).encode()).hexdigest()].append(r[0])
    assert len(got) == len(rows)
    for h, own in groups.items():
        mine = [r for r in got if r["text_sha256"] == h]
        keep = max((x for x in own if x is not None), default=None)
        assert Counter(r["doc_id"] for r in mine) == Counter(own)
        assert {(r["keep_id"], r["group_size"]) for r in mine} == {(keep, len(own))}
        assert [r["doc_id"] for r in mine if r["kept"]] == [keep]


def test_op9(spark, sf_dir):
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").collect()
    got = QUERIES["op9_merkle_audit"](spark, sf_dir).collect()
    bad = lambda i: hashlib.md5(str(-1 if i is None else i).encode()).hexdigest()[:2] == "00"
    want = Counter((p["page_id"], hashlib.sha256((p["html"] or "").encode()).hexdigest(), not bad(p["page_id"])) for p in pages)
    assert Counter((r["page_id"], r["payload_sha256"], r["intact"]) for r in got) == want


def test_op9_descends_into_differing_branches_only(spark, sf_dir, tmp_path):
    uri = f"file://{tmp_path}/warc"
    records = warc.write_replicas(spark.read.parquet(f"{sf_dir}/pages.parquet"), uri)
    rows = records.collect()
    stored = warc.written_tree(records)
    assert all(r["a_intact"] and r["b_intact"] for r in warc.audit(records, uri, stored).collect())
    ids = set()
    for r in rows[:50]:
        with open(f"{tmp_path}/warc/a/shard-{r['shard']:06d}.warc.gz", "rb") as f:
            f.seek(r["at"])
            fields, body = warc.parse(f.read(r["size"]))
        assert hashlib.sha256(body).hexdigest() == r["payload_sha256"] and len(body) == r["payload_bytes"]
        ids.add(fields["WARC-Record-ID"])
    assert len(ids) == 50
    shard, n = next((r["shard"], r["n"]) for r in rows if r["n"] == 40)
    warc.damage(uri, records, f"shard = {shard} AND n = {n}")
    bad, seen = warc.descend(stored, warc.hash_replica(records, uri, "b"))
    assert [tuple(r) for r in bad.collect()] == [(shard, n)]
    size = Counter(r["shard"] for r in rows)
    levels = {k: [len(x) for x in warc.tree(["x"] * v)] for k, v in size.items()}
    want = {(k, v_n - 1, 0) for k, v in levels.items() for v_n in [len(v)]}
    at = n
    for level in range(len(levels[shard]) - 1):
        want |= {(shard, level, c) for c in range(at // 16 * 16, min(levels[shard][level], at // 16 * 16 + 16))}
        at //= 16
    assert {(r["shard"], r["level"], r["node"]) for r in seen.collect()} == want
    # a short file and a missing one, in the other replica
    path = f"{tmp_path}/warc/a/shard-{shard:06d}.warc.gz"
    cut = next(r["at"] + 1 for r in rows if (r["shard"], r["n"]) == (shard, 100))
    import os

    os.truncate(path, cut)
    other = next(k for k in size if k != shard)
    os.remove(f"{tmp_path}/warc/a/shard-{other:06d}.warc.gz")
    got = warc.audit(records, uri, stored).collect()
    assert {(r["shard"], r["n"]) for r in got if not r["a_intact"]} == {(r["shard"], r["n"]) for r in rows if r["shard"] == other or r["shard"] == shard and r["n"] >= 100}
    assert [(r["shard"], r["n"]) for r in got if not r["b_intact"]] == [(shard, n)]


def near_classes(rows, similarity=0.8):
    sets = [frozenset(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if (w := split(r[1])) else None for r in rows]
    root = list(range(len(rows)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            if sets[i] and sets[j] and len(sets[i] & sets[j]) / len(sets[i] | sets[j]) >= similarity:
                root[max(find(i), find(j))] = min(find(i), find(j))
    by = defaultdict(list)
    for i in range(len(rows)):
        by[find(i)].append(i)
    return list(by.values())


def test_op10(spark, sf_dir, rows):
    got = QUERIES["op10_near_dup"](spark, sf_dir).collect()
    want = Counter()
    for own in near_classes(rows):
        least = min((rows[i][0] for i in own if rows[i][0] is not None), default=None)
        want.update((rows[i][0], least, len(own)) for i in own)
    assert Counter((r["doc_id"], r["class_id"], r["class_size"]) for r in got) == want
    assert sum(r["kept"] for r in got) == len(near_classes(rows))


def test_op10_blocks_lose_no_link(spark, monkeypatch):
    """Clusters dealt into blocks give the same components as all pairs."""
    rng = np.random.default_rng(4)
    base = rng.integers(0, 2**40, 40).astype(np.uint64)
    sets = [np.unique(np.where(rng.random(40) < 0.06 * (i % 5), rng.integers(0, 2**40, 40).astype(np.uint64), base)) for i in range(60)]

    def parts(links):
        root = list(range(60))
        find = lambda x: x if root[x] == x else find(root[x])
        for a, b in links:
            root[find(a)] = find(b)
        return {frozenset(i for i in range(60) if find(i) == find(j)) for j in range(60)}

    brute = [(i, j) for i in range(60) for j in range(i) if len(np.intersect1d(sets[i], sets[j])) / len(np.union1d(sets[i], sets[j])) >= 0.8]
    assert parts(near_dup.connect(sets)) == parts(brute)
    monkeypatch.setattr(near_dup, "BLOCK_BYTES", 2000)
    node = lambda i: i.to_bytes(16, "big")
    clusters = spark.createDataFrame([(bytearray(node(i)), bytearray(node(0))) for i in range(60)], "node binary, root binary")
    packed = spark.createDataFrame([(bytearray(node(i)), bytearray(near_dup.pack(s))) for i, s in enumerate(sets)], "node binary, set binary")
    links = [(int.from_bytes(r[0], "big"), int.from_bytes(r[1], "big")) for r in near_dup.verified(clusters, packed).collect()]
    assert parts(links) == parts(brute)


def test_tokens_by_word_equal_the_library():
    e = tokens.Encoder(tokens.public_path(), None)
    texts = ["it's we're DON'T ''s !'s 'ſ x\x1cy \x85z naïve Ünïcode ÀÉ × ÷ ª²³ <|endoftext|> ok", "", " a", "é café", "İstanbul ΣΑΣ", "1234 a1b2 --'ll", "日本語 text", "ábc é"]
    assert e.encode(texts) == e._library(texts)
    rng = np.random.default_rng(8)
    signs = list("aAbsStTdmMreEvVlL'\"'09 \n\t\x00\x1c<|.-=") + ["É", "ß", "ÿ", "×", "À", "e\u0301", "–", "日", "\u0301", "\u00a0", "\x85", "Σ"]
    made = ["".join(rng.choice(signs, rng.integers(0, 60))) for _ in range(3000)]
    assert e.encode(made) == e._library(made)


def test_tokens_of_long_texts_equal_the_library(monkeypatch):
    e = tokens.Encoder(tokens.public_path(), None)
    rng = np.random.default_rng(9)
    texts = ["".join(rng.choice(list("abcdef9 'sé–"), 30_000)), "x" * 9000, "word " * 4000, "=" * 7000 + "7" + "q" * 5000]
    monkeypatch.setattr(tokens, "CHUNK_BYTES", 1000)
    monkeypatch.setattr(tokens, "MOST_WORDS", 1500)
    assert e.encode(texts) == e._library(texts)


def test_previous_factors():
    text = b"abracadabra abracadabra"
    want = [max((k for j in range(i) for k in range(len(text) - i + 1) if text[i : i + k] == text[j : j + k]), default=0) for i in range(len(text))]
    assert suffix_dedup.previous_factors(text) == want
    windows = np.lib.stride_tricks.sliding_window_view(np.frombuffer(text, np.uint8), 5)
    assert suffix_dedup.reaches(windows).tolist() == [n >= 5 for n in want[: len(windows)]]
    rng = np.random.default_rng(0)
    for n in (1, 2, 3, 17, 64, 65, 300):
        letters = rng.integers(97, 99, n + 11).astype(np.uint8)
        made = suffix_dedup.factors(np.lib.stride_tricks.sliding_window_view(letters, 12)[:n])
        assert made.tolist() == [min(12, k) for k in suffix_dedup.previous_factors(letters.tobytes())[:n]]


def test_clear_removes_what_was_written(spark, docs):
    from modelsweep.llm import common

    kept = list(common._written)
    common._written.clear()
    path = common.work_path(spark, "gone")
    docs.limit(1).write.parquet(path)
    common.clear(spark)
    common._written.extend(kept)
    import os

    assert not os.path.exists(path.removeprefix("file://"))
