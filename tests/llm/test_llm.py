"""Training-data operators against brute force on small fixtures, with the odd cases of each."""

import hashlib
import math
import pickle
import re
import time
import zlib
from collections import Counter

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.parquet as pq
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from blockcascade.llm import bpe, common, contamination, language, lines, neardup, quality, rules, scoring, secrets, windows
from blockcascade.llm.queries import ORACLES, QUERIES

WORD = re.compile(r"[^\x20\x09-\x0D]+")
BASE = [f"w{i}" for i in range(400)]


def make_texts() -> list:
    r = np.random.default_rng(4)
    prose = lambda n: " ".join(r.choice(BASE, n))
    a, b = prose(200), prose(160)
    near = a.split()
    near[50] = "changed"
    passage = prose(70)
    line = "this line of ten words stands in more than one text"
    out = [a, a, " ".join(near), b, f"{b}\n{line}", f"{line} today\n{passage} tail", f"lead in {passage}", None, "", "  \n\t ", "one two", "one two", "short text of six words here"]
    out += [f"{line}\nsecond", "the and for with " * 40, "Ünïcode Straße 漢字 " * 30 + passage, "x" * 5000, prose(3000), "tab\tsep\x0bvert\x0cfeed\rret", "<|endoftext|> it's 12 o'clock   \n\n  end "]
    out += [f'password = "Tr0ub4dor&3xyz" token: abcdef123456 AKIA{"A" * 16} {"0123456789abcdef" * 2} pwd: qwerty123 passphrase: kD93#mQz!7Lw', "K" + prose(60), prose(60).upper()]
    return out


@pytest.fixture(scope="module")
def world(tmp_path_factory):
    """A folder of tables with odd rows and columns whose names clash with those the operators make."""
    d = tmp_path_factory.mktemp("world")
    texts = make_texts()
    ids = [i * 7 for i in range(len(texts))]
    n = len(ids)
    docs = pa.table({"doc_id": pa.array(ids, pa.int64()), "text": pa.array(texts, pa.string()), "lang": pa.array([None if i % 5 == 0 else ["en", "de"][i % 2] for i in range(n)], pa.string()), "source": pa.array([None] * n, pa.string()), "n_chars": pa.array([len(t or "") for t in texts], pa.int64()), "score": pa.array(range(n), pa.int64()), "kept": pa.array(["k"] * n), "word": pa.array([1.5] * n), "gone": pa.array([None] * n, pa.int32()), "_fold": pa.array([9] * n, pa.int32())})
    pq.write_table(docs, d / "documents.parquet")
    bench = [" ".join((texts[5] or "").split()[12:40]), "one two", None, "", " ".join((texts[5] or "").split()[12:40]), "never seen words only in here at all ok yes no"]
    pq.write_table(pa.table({"item_id": pa.array(range(len(bench)), pa.int64()), "text": pa.array(bench, pa.string())}), d / "benchmark.parquet")
    pq.write_table(pa.table({"doc_id": pa.array(ids + ids[:2] + [None], pa.int64()), "quality": pa.array([i % 2 for i in range(n)] + [1, None, 0], pa.int32()), "toxic": pa.array([0] * (n + 3), pa.int32())}), d / "labels.parquet")
    return str(d), pd.DataFrame({"doc_id": ids, "text": texts})


@pytest.fixture(scope="module")
def nothing(tmp_path_factory):
    d = tmp_path_factory.mktemp("nothing")
    pq.write_table(pa.table({"doc_id": pa.array([], pa.int64()), "text": pa.array([], pa.string()), "lang": pa.array([], pa.string()), "source": pa.array([], pa.string()), "n_chars": pa.array([], pa.int64())}), d / "documents.parquet")
    pq.write_table(pa.table({"item_id": pa.array([], pa.int64()), "text": pa.array([], pa.string())}), d / "benchmark.parquet")
    pq.write_table(pa.table({"doc_id": pa.array([], pa.int64()), "quality": pa.array([], pa.int32()), "toxic": pa.array([], pa.int32())}), d / "labels.parquet")
    return str(d)


def result(spark, name, d):
    return QUERIES[name](spark, d).toPandas().sort_values("doc_id").reset_index(drop=True)


def sha(x):
    return hashlib.sha256(x.encode()).hexdigest()


def words(t):
    return WORD.findall(t or "")


def test_empty_tables(spark, nothing):
    for name in QUERIES:
        assert QUERIES[name](spark, nothing).count() == 0, name
    assert corpus_pipeline.run(spark, nothing).count() == 0


# ---------------------------------------------------------------- 1


def test_secrets(spark, world):
    d, df = world
    got = result(spark, "op1_secret_scan", d)
    for r, t in zip(got.itertuples(), df.text, strict=True):
        t = t or ""
        spans = [(m.start(), 0, m.end()) for m in secrets.ASSIGN.finditer(t) if len(m[2]) >= 6]
        spans += [(m.start(), 1, m.end()) for m in re.finditer("AKIA[A-Z0-9]+", t) if len(m[0]) >= 20] + [(m.start(), 2, m.end()) for m in re.finditer("[0-9a-f]+", t) if len(m[0]) >= 24]
        base = ",".join(f"{secrets.KINDS[k]}:{a}:{b}" for a, k, b in sorted(spans))
        assert r.base_sha256 == sha(base) and (r.n_assign, r.n_access, r.n_hex) == tuple(sum(k == i for _, k, _ in spans) for i in range(3))
        assert set(base.split(",")) <= set(r.spans.split(",")) or not base
    assert got.n_guess.sum() >= 1
    assert not secrets.base_spans("ſecret = abcdefgh") and not secrets.base_spans("toKen = abcdefgh")


def test_secrets_under_longer_names_and_prose(spark):
    texts = ["DB_PASSWORD: Tr0ub4dor&3", "db_password=Xq9!vRt2#mLp", 'my_password = "k9#Qz!vT"', "export API_TOKEN=zx!9-qq@@@", "dbPassword=q!8Zr#2vK"]
    texts += ["The secret is patience", "the password was forgotten", "Das passwd is Gewitterwolken", "Gewitterwolken ziehen auf", "schwarze Gewitterwolken"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: r.n_guess for r in secrets.scan(docs).collect()}
    assert [got[i] for i in range(10)] == [1] * 5 + [0] * 5


def test_guess_costs():
    cost = secrets.guess_cost
    assert cost("") == 0 and cost("password") < cost("p4ssw0rd") < cost("kD93#mQz!7Lw")
    assert cost("qwertyuiop") < 6 and cost("aaaaaaaaaaaa") < 5 and cost("20240131") < 6 and cost("password123") < secrets.MIN_LOG10 < cost("kD93#mQz!7Lw")

    def slow(v):  # all ways to cut the value
        seg, n = secrets._segments(v), len(v)

        def rest(i, was_brute):
            if i == n:
                return 0.0
            cut = secrets._CUT if i else 0.0
            step = secrets._alphabet(v[i]) + rest(i + 1, True) + (0.0 if was_brute else cut)
            return min([step, *(c + cut + rest(e, False) for e, c in seg[i])])

        return rest(0, False)

    for v in ("abc123xx", "Passw0rd!", "qwe2020zz", "ababab1", "monkey"):
        assert math.isclose(cost(v), slow(v), abs_tol=1e-9)
    assert cost("x" * 20000) < 10
    unit = "kD93#mQz!7LwPx-2Vb%tY&ue8"  # longer than the units that are compared at every place
    assert cost(unit * 3) < cost(unit) + 1 and cost("zz" + unit * 3 + "9") < cost(unit) + 6
    there = "abcdefghijklmnopqrstuvwxyz"
    assert cost(there + there[-2::-1]) < 6 and cost(there + there[-2::-1] + "#") < 9


def test_guess_cost_is_linear():
    began = time.perf_counter()
    assert secrets.guess_cost("x" * 10**6) < 10
    assert secrets.guess_cost("ab" * 10**4 + "kD93#mQz!7Lw") > secrets.MIN_LOG10
    assert time.perf_counter() - began < 8


def test_added_spans_against_all_cuts(spark):
    """The values in context that the operator reports are those whose cheapest cut, among all of them, takes enough guesses."""
    values = ["monkey12", "Tr0ub4dor&3", "qwe2020zz", "kD93#mQz!", "aaaabbbb", "7Lw!", "dragon!!", "20240131", "xk9$Wq", "zxcvbnm1"]
    docs = spark.createDataFrame([(i, f"we note pwd: {v} here") for i, v in enumerate(values)], "doc_id long, text string")
    known = secrets.known_words(docs)

    def cheapest(v):
        seg, n = secrets._segments(v, known), len(v)

        def rest(i, was_brute):
            if i == n:
                return 0.0
            cut = secrets._CUT if i else 0.0
            return min([secrets._alphabet(v[i]) + rest(i + 1, True) + (0.0 if was_brute else cut), *(c + cut + rest(e, False) for e, c in seg[i])])

        return rest(0, False)

    got = {r.doc_id: r.spans for r in secrets.scan(docs).collect()}
    for i, v in enumerate(values):
        shown = v.rstrip(".,;:!?)]}")
        assert got[i] == (f"guess:13:{13 + len(shown)}" if cheapest(shown) >= secrets.MIN_LOG10 else ""), v
    assert {bool(x) for x in got.values()} == {True, False}


# ---------------------------------------------------------------- 2, 8


def test_quality_network_gradient():
    r = np.random.default_rng(0)
    texts = [bytes(r.integers(97, 123, int(n)).astype(np.uint8)) for n in (5, 300, 900)]
    net, y, w = quality.ByteNet(), np.array([1.0, 0, 1]), np.ones(3)
    data, off = quality.joined(texts)
    net.bias[:] = r.normal(0, 0.1, quality.FILTERS)  # away from the kink at 0
    grads = net.gradient(data, off, y, w)

    def loss():
        p = net.predict(data, off)
        return float(-(y * np.log(p) + (1 - y) * np.log(1 - p)).mean())

    for p, g in zip(net.params(), grads, strict=True):
        at = np.unravel_index(np.abs(g).argmax(), g.shape)
        old = p[at]
        p[at] = old + 2e-3
        up = loss()
        p[at] = old - 2e-3
        down = loss()
        p[at] = old
        assert abs((up - down) / 4e-3 - g[at]) < 0.05 * abs(g[at]) + 2e-3


def test_quality_learns_and_scores_whole_texts(spark):
    d = "/root/testdata/sf0.01"
    got = QUERIES["op2_quality_classifier"](spark, d).toPandas().merge(pd.read_parquet(f"{d}/labels.parquet"), on="doc_id")
    held = got[got.held_out]
    assert (held.predicted == held.quality).mean() > 0.9 and got.score.between(0, 1).all()
    assert (held.held_out == [zlib.crc32(str(i).encode()) % 5 == 0 for i in held.doc_id]).all()
    net = quality.ByteNet()
    long = b"good text " * 3000
    assert net.predict(*quality.joined([long]))[0] != net.predict(*quality.joined([long + b"\x01\x02" * 400]))[0]
    alone = [net.predict(*quality.joined([t]))[0] for t in (b"", b"abc", long)]
    assert np.allclose(net.predict(*quality.joined([b"", b"abc", long])), alone, atol=1e-5)


def test_language(spark, world):
    d = "/root/testdata/sf0.01"
    got = QUERIES["op8_language_id"](spark, d).toPandas().merge(pd.read_parquet(f"{d}/documents.parquet", columns=["doc_id", "lang"]), on="doc_id")
    assert (got[got.held_out].lang_pred == got[got.held_out].lang).mean() > 0.95
    odd = result(spark, "op8_language_id", world[0])
    assert len(odd) == len(world[1]) and (odd.lang_pred[[7, 8, 9]] == "und").all() and (odd.score[[7, 8, 9]] == 0).all()
    flat, bounds = language.grams(["abc", None, "x"])
    assert bounds.tolist() == [0, 6, 6, 7] and len(flat) == 7


def test_quality_network_against_plain_loops():
    """The forward pass, value by value: embeddings, filters at every fourth byte, half chunks, chunks, three poolings."""
    r = np.random.default_rng(1)
    net = quality.ByteNet()
    net.bias[:] = r.normal(0, 0.1, quality.FILTERS)
    net.shift[:] = 0.3
    texts = [bytes(r.integers(32, 127, n).astype(np.uint8)) for n in (0, 1, 3, 255, 256, 257, 700, 1500)]
    got = net.predict(*quality.joined(texts))
    for text, p in zip(texts, got, strict=True):
        span = quality.BLOCK * quality.STEP
        halves = len(text) // span + 1
        codes = list(text) + [quality.PAD] * (halves * span + quality.STEP - len(text))
        peaks = []
        for h in range(halves):
            rows = []
            for i in range(h * quality.BLOCK, (h + 1) * quality.BLOCK):
                x = np.concatenate([net.embed[c] for c in codes[i * 4 : i * 4 + 8]])
                rows.append(x.astype(float) @ net.filters)
            peaks.append(np.max(rows, axis=0))
        chunks = [np.maximum(np.maximum(peaks[k], peaks[min(k + 1, halves - 1)]) + net.bias, 0) for k in range(max(1, halves - 1))]
        logit = np.concatenate([np.mean(chunks, 0), np.max(chunks, 0), np.min(chunks, 0)]) @ net.out + net.shift[0]
        assert math.isclose(p, 1 / (1 + math.exp(-logit)), abs_tol=1e-4), len(text)


def test_language_against_plain_bayes(spark):
    """Posteriors from counts by hand, shares of the languages included, also when languages are scored in groups."""
    r = np.random.default_rng(2)
    letters = {"aa": "abcde", "bb": "cdefg", "cc": "efghi"}
    rows = [(i, k, " ".join("".join(r.choice(list(letters[k]), 4)) for _ in range(5))) for i, k in enumerate(["aa"] * 9 + ["bb"] * 5 + ["cc"] * 2)]
    docs = spark.createDataFrame(rows, "doc_id long, lang string, text string").withColumn("held_out", F.lit(False))
    counts = {k: Counter() for k in letters}
    for _, k, t in rows:
        counts[k].update(language.grams([t])[0].tolist())
    share = Counter(k for _, k, _ in rows)

    def by_hand(t):
        logs = {k: math.log(share[k] / len(rows)) + sum(math.log((counts[k][g] + 1) / (sum(counts[k].values()) + language.BINS)) for g in language.grams([t])[0].tolist()) for k in letters}
        top = max(logs, key=logs.get)
        return top, 1 / sum(math.exp(x - logs[top]) for x in logs.values())

    for group in (128, 2, 1):
        old, language.GROUP = language.GROUP, group
        try:
            got = language.classify(docs, language.train(docs)).collect()
        finally:
            language.GROUP = old
        for row in got:
            want = by_hand(rows[row.doc_id][2])
            assert row.lang_pred == want[0] and math.isclose(row.score, want[1], rel_tol=1e-3)


def test_odd_rows_in_every_operator(spark, world, tmp_path):
    """Rows without doc_id, equal rows twice, and a text of megabytes: every query gives a row for each input row."""
    d, df = world
    docs = pq.read_table(f"{d}/documents.parquet")
    long = " ".join(np.random.default_rng(3).choice([f"v{i}" for i in range(5000)], 250_000).tolist())
    extra = docs.slice(0, 4).to_pylist()
    extra += [{**extra[0], "doc_id": None, "text": "a row without a number " * 12}, {**extra[0], "doc_id": 100_000, "text": long}]
    every = pa.concat_tables([docs, pa.Table.from_pylist(extra, docs.schema)])
    pq.write_table(every, tmp_path / "documents.parquet")
    for name in ("benchmark", "labels"):
        pq.write_table(pq.read_table(f"{d}/{name}.parquet"), tmp_path / f"{name}.parquet")
    for name, query in QUERIES.items():
        got = query(spark, str(tmp_path)).toPandas()
        ids = Counter(got.doc_id.dropna().astype(int))
        assert set(ids) == {*df.doc_id, 100_000} and got.doc_id.isna().sum() == 1, name
        plain = got.loc[got.doc_id.isin(df.doc_id[:4])].astype(str)
        assert len(plain) == 8 and (plain.groupby("doc_id").nunique() == 1).all().all(), name
    assert corpus_pipeline.run(spark, str(tmp_path)).count() > 0


# ---------------------------------------------------------------- 3


def shingles(t):
    w = [x.translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")) for x in words(t)]
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()


def grouped(df):
    sets = {r.doc_id: shingles(r.text) for r in df.itertuples()}
    comp = {i: i for i in sets}

    def find(i):
        while comp[i] != i:
            i = comp[i]
        return i

    ids = sorted(sets)
    for x in ids:
        for y in ids:
            if x < y and sets[x] and sets[y] and 100 * len(sets[x] & sets[y]) >= 75 * len(sets[x] | sets[y]):
                a, b = sorted((find(x), find(y)))
                comp[b] = a
    return [(i, len(sets[i]), find(i)) for i in ids]


def test_near_dedup(spark, world):
    d, df = world
    got = result(spark, "op3_minhash_near_dedup", d)
    assert list(zip(got.doc_id, got.n_shingles, got.component_id, strict=True)) == grouped(df)
    assert (got.kept == (got.doc_id == got.component_id)).all()


def test_near_dedup_of_many_edited_copies(spark, tmp_path):
    r = np.random.default_rng(8)
    base = [f"t{i}" for i in r.integers(0, 10**6, 140)]
    texts = []
    for k in range(150):
        w = list(base)
        for i in r.choice(140, int(r.integers(0, 30)), replace=False):
            w[i] = f"e{k}x{i}"
        texts.append(" ".join(w))
    df = pd.DataFrame({"doc_id": range(150), "text": texts})
    df.to_parquet(tmp_path / "documents.parquet", index=False)
    got = result(spark, "op3_minhash_near_dedup", str(tmp_path))
    assert list(zip(got.doc_id, got.n_shingles, got.component_id, strict=True)) == grouped(df)


def test_filters_lose_no_link(spark):
    """Every pair of sets that reaches the bound passes places, sizes and bitmaps, whatever the other sets are."""
    r = np.random.default_rng(3)
    pool, rows = r.integers(0, 2**62, 300), []
    for k in range(120):
        own = set(r.choice(pool, int(r.integers(1, 90)), replace=False).tolist())
        rows.append(sorted(own))
        rows.append(sorted({x for x in own if r.random() < r.uniform(0.8, 1)} | set(r.integers(0, 2**62, int(r.integers(0, 1 + len(own) // 8))).tolist())) or [k])
    flat = np.concatenate([np.array(x, np.uint64) for x in rows])
    lanes = neardup.bitmaps(flat, np.concatenate([[0], np.cumsum([len(x) for x in rows])]))
    full = spark.createDataFrame([(i, len(x), x, *map(int, lanes[:, i])) for i, x in enumerate(rows)], neardup._SETS).cache()
    some = full.select("doc", F.col("doc").alias("comp"))
    got = {(p.u, p.v) for p in neardup.admitted(neardup.postings(some, full), full).collect()}
    want = {(i, j) for i, x in enumerate(rows) for j, y in enumerate(rows) if i < j and 100 * len({*x} & {*y}) >= 75 * len({*x} | {*y})}
    assert len(want) > 50 and want <= got and len(got) < 3 * len(want)


def test_recall_at_the_bound(spark):
    """Pairs between 0.75 and 0.80 that stand alone meet in a table."""
    r = np.random.default_rng(5)
    texts, n = [], 600
    for k in range(n):
        w = [f"r{k}x{i}" for i in range(124)]
        texts.append(" ".join(w))
        for i in (20, 60, 100):  # 15 of 120 shingles differ: 105 / 135
            w[i] = "other"
        texts.append(" ".join(w))
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(4)
    found = neardup.group(docs).where("not kept").count()
    assert found >= 0.998 * n


def test_hashes_hold_on_patterned_words(spark):
    """Two words of 1,024 letters in a pattern that cancels out in polynomials modulo 2^64 are different words."""
    bits = [bin(i).count("1") & 1 for i in range(1024)]
    one, two = ("".join("ab"[b ^ flip] for b in bits) for flip in (0, 1))
    rest = " ".join(f"q{i}" for i in range(59))
    docs = spark.createDataFrame([(1, f"{one} {rest}"), (2, f"{two} {rest}")], "doc_id long, text string")
    assert {r.doc_id: r.n_removed for r in windows.remove(docs).collect()} == {1: 0, 2: 59}
    sequences = [" ".join("ab"[b ^ flip] for b in bits) for flip in (0, 1)]
    column = pa.array([f"{one} {rest}", f"{two} {rest}", *sequences])
    for family in (0, 1):
        word, first = common.word_hashes(*common.utf8(column), family)
        assert len(set(common.ordered_hash(word, first, family).tolist())) == 4


# ---------------------------------------------------------------- 4


def test_rules(spark, world):
    d, df = world
    got = result(spark, "op4_quality_rules", d)
    for r, t in zip(got.itertuples(), df.text, strict=True):
        t, w = t or "", words(t)
        g = [tuple(w[i : i + 5]) for i in range(len(w) - 4)]
        c = Counter(g)
        rep = len({p for i, x in enumerate(g) if c[x] > 1 for p in range(i, i + 5)})
        ls = [x for x in t.split("\n") if WORD.search(x)]
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == (len(w), sum(map(len, w)), sum(ch in "#*$%&|<>" for ch in t), len(ls) - len(set(ls)), rep)
        failed = len(w) < 10 or 100 * rep > 20 * len(w)
        assert r.base_failed == failed and (not failed or not r.kept)


def test_divergence(spark):
    df = spark.createDataFrame([([0.5, 0.5, 0.0],)], "p array<double>")
    got = df.select(rules.js_distance(df.p, [0.25, 0.25, 0.5]).alias("x")).first().x
    kl = lambda a, b: sum(x * math.log2(x / y) for x, y in zip(a, b, strict=True) if x)
    m = [0.375, 0.375, 0.25]
    assert math.isclose(got, math.sqrt((kl([0.5, 0.5, 0], m) + kl([0.25, 0.25, 0.5], m)) / 2), abs_tol=1e-12)


# ---------------------------------------------------------------- 5


def test_windows(spark, world):
    d, df = world
    first = {}
    for r in df.itertuples():
        w = words(r.text)
        for i in range(len(w) - 49):
            first.setdefault(tuple(w[i : i + 50]), r.doc_id)
    got = result(spark, "op5_substring_dedup", d)
    assert got.n_removed.sum() > 0
    for r, t in zip(got.itertuples(), df.text, strict=True):
        w = words(t)
        gone = {p for i in range(len(w) - 49) if first[tuple(w[i : i + 50])] < r.doc_id for p in range(i, i + 50)}
        assert (r.n_words, r.n_removed, r.kept_sha256) == (len(w), len(gone), sha(" ".join(x for i, x in enumerate(w) if i not in gone)))


def test_sliding_minimum():
    h = np.random.default_rng(1).integers(0, 6, 300).astype(np.uint64)
    for width in (1, 2, 7, 43):
        assert windows.sliding_argmin(h, width).tolist() == [i + int(h[i : i + width].argmin()) for i in range(300 - width + 1)]


# ---------------------------------------------------------------- 6


def low_words(t):
    t = (t or "").translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"))
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", t)


def test_contamination(spark, world):
    d, df = world
    bench = pd.read_parquet(f"{d}/benchmark.parquet")
    got = result(spark, "op6_benchmark_decontamination", d)
    assert got.contaminated.any() and not got.contaminated.all()
    for r, t in zip(got.itertuples(), df.text, strict=True):
        w, hit, items = low_words(t), set(), set()
        for b in bench.itertuples():
            v = low_words(b.text)
            for s in range(max(1, len(v) - 9)) if v else ():
                g = v[s : s + 10]
                for i in range(len(w) - len(g) + 1):
                    if w[i : i + len(g)] == g:
                        hit |= set(range(i, i + len(g)))
                        items.add(str(b.item_id))
        assert (r.n_words, r.n_hit, r.n_items, r.items_sha256, r.contaminated) == (len(w), len(hit), len(items), sha(",".join(sorted(items))), bool(hit))


def test_proximity(spark):
    docs = spark.createDataFrame([(1, "zebra x x quagga common common"), (2, "zebra " + "common " * 30 + "quagga"), (3, None)], "doc_id long, text string")
    bench = spark.createDataFrame([(7, "common common zebra quagga")], "item_id long, text string")
    assert [tuple(r) for r in contamination.proximity(docs, bench, 5).select("item_id", "doc_id", "gap").collect()] == [(7, 1, 3)]
    absent = spark.createDataFrame([(8, "common nowhere zebra quagga")], "item_id long, text string")  # a term that never occurs is none of the two
    assert [tuple(r) for r in contamination.proximity(docs, absent, 5).select("item_id", "doc_id", "gap").collect()] == [(8, 1, 3)]


def test_oracles_agree(spark):
    """Each operator with SQL against DuckDB on whole tables."""
    import duckdb

    d = "/root/testdata/sf0.001"
    con = duckdb.connect()
    for name in ("documents", "benchmark"):
        con.execute(f"CREATE VIEW {name} AS SELECT * FROM '{d}/{name}.parquet'")
    for name, sql in ORACLES.items():
        want = con.execute(sql).df()
        got = QUERIES[name](spark, d).toPandas()
        assert sorted(got.columns) == sorted(want.columns), name
        key = ["doc_id"]
        got, want = (x[sorted(x.columns)].sort_values(key).reset_index(drop=True) for x in (got, want))
        pd.testing.assert_frame_equal(got, want, check_dtype=False)


# ---------------------------------------------------------------- 7


def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row = row, [i]
        for j, y in enumerate(b, 1):
            row.append(min(last[j] + 1, row[-1] + 1, last[j - 1] + (x != y)))
    return row[-1]


def test_lines(spark, world):
    d, df = world
    got = result(spark, "op7_line_dedup", d)
    seen = []
    for r, t in zip(got.itertuples(), df.text, strict=True):
        own = t.split("\n") if t is not None else []
        kept = []
        for x in own:
            w = x.encode().split()
            if len(w) >= lines.MIN_WORDS and any(abs(len(w) - len(y)) < 2 and distance(w, y) <= 1 for y in seen):
                seen.append(w)
                continue
            if len(w) >= lines.MIN_WORDS:
                seen.append(w)
            kept.append(x)
        assert (r.n_lines, r.n_removed, r.kept_sha256) == (len(own), len(own) - len(kept), sha("\n".join(kept))), t
    assert got.n_removed.sum() >= 3


def test_short_repeated_lines_go(spark, tmp_path):
    texts = ["Home\nContact us today\n\nother", "Home\n\nContact us today\nnew", "Home\nContact us now\nAbout", "us\nContact all us today\nAbout x y z"]
    pd.DataFrame({"doc_id": range(4), "text": texts}).to_parquet(tmp_path / "documents.parquet", index=False)
    kept = {r.doc_id: r.text for r in lines.stage_lines(spark, spark.read.parquet(str(tmp_path / "documents.parquet")), "").collect()}
    assert kept == {0: texts[0], 1: "\nnew", 2: "About", 3: "us\nAbout x y z"}


def test_one_edit():
    r = np.random.default_rng(2)
    for _ in range(300):
        a, b = (list(r.integers(0, 3, int(r.integers(0, 6)))) for _ in "ab")
        assert lines.one_edit(a, b) == (distance(a, b) <= 1)


# ---------------------------------------------------------------- 9, 10


def test_bpe_equals_the_library(spark, world):
    from tokenizers import Tokenizer

    d, df = world
    library = Tokenizer.from_file(bpe.default_file())
    got = result(spark, "op9_bpe_encoding", d)
    for r, t in zip(got.itertuples(), df.text, strict=True):
        ids = library.encode(t or "", add_special_tokens=False).ids
        assert (r.n_tokens, r.ids_sha256) == (len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest())
        assert r.decoded_sha256 == sha(library.decode(ids, skip_special_tokens=False))
    back = bpe.decode(bpe.encode(spark.read.parquet(f"{d}/documents.parquet"))).toPandas().sort_values("doc_id")
    assert back.text.tolist() == [t or "" for t in df.text]


def test_scoring_base(spark, world):
    d, df = world
    got = result(spark, "op10_lm_scoring", d)
    tokens = [[w.translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")) for w in words(t)] + [None] for t in df.text]
    held = [zlib.crc32(str(i).encode()) % 7 == 2 for i in df.doc_id]
    c = Counter(x for t, h in zip(tokens, held, strict=True) if not h for x in t)
    n, v = sum(c.values()), len(c)
    for r, t, h in zip(got.itertuples(), tokens, held, strict=True):
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (h, len(t), sum(c[x] > 0 for x in t), n)
        assert math.isclose(r.base_score, sum(math.log10((c[x] + 1) / (n + v + 1)) for x in t), rel_tol=1e-9)
        assert r.score < 0


def test_attention_scores_each_id_once_under_the_mask():
    m = scoring.Attention(500, 499)
    r = np.random.default_rng(6)
    m.set_classes(r.integers(0, 50, 500).astype(float))
    for n in (0, 1, 23, 24, 25, 100):
        ids = r.integers(0, 499, n)
        seq, total, done, k = np.concatenate([[499], ids, [499]]), 0.0, 0, 0
        while done < n + 1:
            lo = k * scoring.STEP
            w = seq[lo : lo + scoring.WINDOW]
            for i in range(len(w)):
                if done <= lo + i <= n:
                    x = m.embed[w[: i + 1]] + m.place[: i + 1]
                    a = np.exp(x @ m.k @ (x[-1] @ m.q) / 4)
                    h = x[-1] + (a / a.sum()) @ (x @ m.v) @ m.o
                    z = (h + np.maximum(h @ m.up + m.up_b, 0) @ m.down) @ m.out + m.out_b
                    t = seq[lo + i + 1]
                    total += z[m.cls[t]] - np.log(np.exp(z).sum()) + m.share[t]
                    done += 1
            k += 1
        assert math.isclose(m.score(ids, np.array([0, n]))[0], total / math.log(10), rel_tol=1e-4)
    shares = np.bincount(m.cls, np.exp(m.share))
    assert np.allclose(shares[shares > 0], 1)


def test_scoring_attends_only_where_it_scores(monkeypatch):
    m, seen, own = scoring.Attention(500, 499), [], scoring.Attention.attend
    monkeypatch.setattr(scoring.Attention, "attend", lambda self, t, *first: seen.append(len(t) * (scoring.WINDOW - sum(first))) or own(self, t, *first))
    m.score(np.arange(400) % 499, np.array([0, 10, 400]))
    assert sum(seen) == 2 * scoring.WINDOW + scoring.STEP * -(-(391 - scoring.WINDOW) // scoring.STEP)


def test_attention_gradient():
    m, r = scoring.Attention(50, 49), np.random.default_rng(4)
    m.set_classes(r.integers(0, 9, 50).astype(float))
    m.embed = m.embed.astype(float)
    for name in m.NAMES:
        setattr(m, name, getattr(m, name).astype(float))
    t, nxt, real = r.integers(0, 49, (40, scoring.WINDOW)), r.integers(0, 49, (40, scoring.WINDOW)), r.random((40, scoring.WINDOW)) < 0.9
    for name, g in zip(m.NAMES, m.gradient(t, nxt, real)[0], strict=True):
        w, step = getattr(m, name), r.normal(0, 1, g.shape)
        ends = []
        for e in (1e-6, -1e-6):
            setattr(m, name, w + e * step)
            ends.append(m.gradient(t, nxt, real)[2])
        setattr(m, name, w)
        assert math.isclose((ends[0] - ends[1]) / 2e-6, float((g * step).sum()), rel_tol=3e-2)  # units at their bend differ


def test_scoring_classes_hold_ids_that_follow_alike_ids():
    """Counts of pairs against a plain loop; ids of one context end in one class; shares add up to 1 in each class."""
    r = np.random.default_rng(6)
    size, end = 400, 399
    kind = scoring.kinds(np.arange(size)[::-1])
    assert kind[: scoring.OWN_KIND].tolist() == list(range(scoring.OWN_KIND)) and kind.max() < scoring.KINDS
    texts = [r.integers(0, end, n).tolist() for n in (7, 0, 1, 300)]
    column = pa.array([np.array(x, np.uint16).tobytes() for x in texts], pa.binary())
    (got,) = scoring.count_after(iter([pa.RecordBatch.from_arrays([column], names=["ids"])]), kind, end)
    want = {}
    for x in texts:
        for before, now in zip([end, *x], [*x, end], strict=True):
            key = now * scoring.KINDS + int(kind[before])
            want[key] = want.get(key, 0) + 1
    assert dict(zip(got["pair"].to_pylist(), got["n"].to_pylist(), strict=True)) == want

    after = np.zeros((size, scoring.KINDS))
    group = np.arange(size) % 2  # even ids follow the first kinds, odd ids the last ones; ids from 380 on never occur
    for i in range(380):
        after[i, group[i] * 32 : group[i] * 32 + 32] = r.integers(1, 5, 32)
    model = scoring.Attention(size, end)
    model.set_classes(after.sum(1), after)
    even, odd = (set(model.cls[:380][group[:380] == g].tolist()) for g in (0, 1))
    assert not even & odd
    sums = np.bincount(model.cls, np.exp(model.share), scoring.CLASSES)
    assert np.allclose(sums[np.unique(model.cls)], 1)


def test_scoring_learns_from_all_of_every_training_text(spark, tmp_path):
    r = np.random.default_rng(3)
    n = 1600  # more documents than any fixed sample held, and one that goes on for long
    texts = [" ".join(r.choice(BASE[:40], 6)) for _ in range(n)]
    texts[0] = "w1 " * 4000 + "zebra quagga " * 50
    df = pd.DataFrame({"doc_id": range(n), "held_out": [False] * n, "text": texts})
    docs = spark.createDataFrame(df, "doc_id long, held_out boolean, text string")
    coder = bpe.Bpe(bpe.default_file())
    ids = docs.mapInArrow(lambda it: scoring.encode(it, coder), "doc_id long, held_out boolean, text string, ids binary")
    got = {x.id: x.n for x in ids.select("ids").mapInArrow(lambda it: scoring.count_ids(it, coder.size, 50256), "id long, n long").groupBy("id").sum("n").toDF("id", "n").collect()}
    flat, bounds = coder.merge([b" " + w.encode() for t in texts for w in t.split()])
    want = Counter(flat.tolist())
    want[50256] += n
    assert got == dict(want)
    for width in (1, 23, 24, 60):  # in a pass each id is asked for once
        _, nxt, real, _, _ = scoring.windows(np.arange(width), np.array([0, width]), 99, scoring.WINDOW)
        assert sorted(nxt[real].tolist()) == [*range(width), 99]
    start = scoring.Attention(coder.size, 50256)
    model = scoring.fit(ids.select("ids"), coder.size, 50256)
    known = [i for i in want if i != 50256]
    assert (model.embed[known] != start.embed[known]).any(1).all()
    start.set_classes(np.bincount(flat, minlength=coder.size).astype(float))
    assert model.score(flat, np.array([0, len(flat)]))[0] > start.score(flat, np.array([0, len(flat)]))[0]


def test_scoring_tallies_words_as_it_encodes(monkeypatch):
    """Words of training texts and their ends against a plain count, in one go and given out whenever a few are held."""
    coder = bpe.Bpe(bpe.default_file())
    texts, held = ["a b  a", None, "", "B b zebra a", "zebra only here", "x y"], [False, False, True, False, True, None]
    batch = pa.RecordBatch.from_arrays([pa.array(range(6)), pa.array(held), pa.array(texts)], names=["doc_id", "held_out", "text"])
    want = Counter()
    for t, h in zip(texts, held, strict=True):
        if h is False:
            want.update([*(common.word_hashes(*common.utf8(pa.array([w])))[0].view(np.int64)[0] for w in (t or "").lower().split()), scoring.END_WORD])
    for kept in (scoring.KEPT, 2):
        monkeypatch.setattr(scoring, "KEPT", kept)
        monkeypatch.setattr(scoring.Tally, "ROW", 3)
        got, rows = Counter(), []
        for out in scoring.encode(iter([batch, batch.slice(6), batch]), coder, True):
            for r in out.to_pylist():
                if r["tally"]:
                    assert r["doc_id"] is r["text"] is r["ids"] is r["held_out"] is None and len(r["word"]) == len(r["n"]) <= 3
                    got.update(dict(zip(r["word"], r["n"], strict=True)))
                else:
                    rows.append((r["doc_id"], r["held_out"], r["text"]))
        assert rows == 2 * list(zip(range(6), held, texts, strict=True))
        assert got == Counter({w: 2 * n for w, n in want.items()}) and min(got.values()) > 0
        assert not any(r["tally"] for out in scoring.encode(iter([batch.slice(4)]), coder, True) for r in out.to_pylist())  # nothing to learn from


def test_scoring_keeps_words_from_task_to_task(monkeypatch):
    coder, merged, own = bpe.Bpe(bpe.default_file()), [], bpe.Bpe.merge
    monkeypatch.setattr(bpe.Bpe, "merge", lambda self, w: merged.extend(w) or own(self, w))
    batch = pa.RecordBatch.from_arrays([pa.array([1]), pa.array([False]), pa.array(["some words and some more words"])], names=["doc_id", "held_out", "text"])
    first, again = ([x.to_pylist() for x in scoring.encode(iter([batch]), coder)] for _ in "ab")
    assert first == again and sorted(merged) == [b" and", b" more", b" some", b" words"]
    scoring.trim()
    list(scoring.encode(iter([batch]), coder))
    assert len(merged) == 8


def test_places_equal_a_dictionary():
    r = np.random.default_rng(2)
    for n in (0, 1, 2, 300, 20000):
        keys = r.permutation(np.unique(np.append(r.integers(-(1 << 62), 1 << 62, n), np.arange(n // 2))))  # 0 is a key from two on
        at = {k: i for i, k in enumerate(keys.tolist())}
        values = np.concatenate([keys, r.integers(-(1 << 62), 1 << 62, 500), np.arange(-9, 400)])
        for places in (common.Places(keys), pickle.loads(pickle.dumps(common.Places(keys)))):
            assert places(values).tolist() == [at.get(v, -1) for v in values.tolist()]


def test_scoring_without_training_texts(spark, tmp_path):
    held = [i for i in range(200) if zlib.crc32(str(i).encode()) % 7 == 2][:5]
    pd.DataFrame({"doc_id": held, "text": ["a b", "", None, "c", "a a a"]}).to_parquet(tmp_path / "documents.parquet", index=False)
    got = result(spark, "op10_lm_scoring", str(tmp_path))
    assert got[["n_tokens", "n_known", "train_tokens", "base_score"]].values.tolist() == [[n, 0, 0, 0.0] for n in (3, 1, 1, 2, 4)]


# ---------------------------------------------------------------- pipeline


def test_pipeline_stages(spark, world):
    d, df = world
    docs = spark.read.parquet(f"{d}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES[1:-1]:
        out = stage(spark, docs, d)
        assert out.columns == docs.columns and dict(out.dtypes) == dict(docs.dtypes), name
    kept = {r.doc_id: r.text for r in corpus_pipeline.STAGES[1][1](spark, docs, d).collect()}
    assert 7 not in kept and 0 in kept and kept[49] is None and kept[56] == ""
    near = {r.doc_id for r in corpus_pipeline.STAGES[2][1](spark, docs, d).collect()}
    assert near == {i for i, _, c in grouped(df) if i == c}
    clean = {r.doc_id for r in corpus_pipeline.STAGES[3][1](spark, docs, d).collect()}
    assert clean == set(result(spark, "op6_benchmark_decontamination", d).query("not contaminated").doc_id)
    first = corpus_pipeline.STAGES[0][1](spark, docs, d)
    assert first.columns == docs.columns and first.count() <= len(df)


def test_pipeline_from_end_to_end(spark, tmp_path):
    """All stages one after the other against brute force; the classifier's decisions are taken from its own query."""
    d = "/root/testdata/sf0.001"
    got = corpus_pipeline.run(spark, d).toPandas().sort_values("doc_id").reset_index(drop=True)
    docs = pd.read_parquet(f"{d}/documents.parquet")
    accepted = {r.doc_id for r in QUERIES["op2_quality_classifier"](spark, d).collect() if r.predicted == 1}
    seen, texts = {}, {}
    for r in docs[docs.doc_id.isin(accepted)].sort_values("doc_id").itertuples():
        kept = []
        for x in r.text.split("\n"):
            w = tuple(x.encode().split())
            forms = {("w", w), *(("d", w[:i] + w[i + 1 :]) for i in range(len(w))), *(("r", i, w[:i] + w[i + 1 :]) for i in range(len(w)))}
            near = len(w) > 1 and (("d", w) in seen or any(f in seen for f in forms if f[0] == "r") or any(("w", f[1]) in seen for f in forms if f[0] == "d" and len(f[1]) > 1))
            gone = bool(w) and (("w", w) in seen or near)
            if w:
                for f in forms if len(w) > 1 else {("w", w)}:
                    seen.setdefault(f, 1)
            if not gone:
                kept.append(x)
        if len(kept) == len(r.text.split("\n")) or words("\n".join(kept)):
            texts[r.doc_id] = "\n".join(kept)
    left = {i: texts[i] for i, _, c in grouped(pd.DataFrame({"doc_id": list(texts), "text": list(texts.values())})) if i == c}
    bench = [low_words(t) for t in pd.read_parquet(f"{d}/benchmark.parquet").text]
    windows_ = {tuple(v[s : s + 10]) for v in bench if v for s in range(max(1, len(v) - 9))}
    sizes = {len(w) for w in windows_}

    def dirty(t):
        w = low_words(t)
        return any(tuple(w[i : i + k]) in windows_ for k in sizes for i in range(len(w) - k + 1))

    from tokenizers import Tokenizer

    library = Tokenizer.from_file(bpe.default_file())
    want = {i: len(library.encode(t, add_special_tokens=False).ids) for i, t in left.items() if not dirty(t)}
    assert dict(zip(got.doc_id, got.n_tokens, strict=True)) == want


def test_queries_and_sql_are_registered():
    assert [k.split("_")[0] for k in QUERIES] == [f"op{i}" for i in range(1, 11)]
    assert set(ORACLES) <= set(QUERIES)
