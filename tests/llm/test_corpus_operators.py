"""Near-dedup of texts and vectors, toxicity, secrets, mixing, URL rules, and the pipeline against brute force."""

import hashlib
import re
import zlib
from collections import defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from wavefront.llm import linking, mixing, near_dedup, registry, secret_scan, toxicity, url_filter, vector_dedup

WORDS = [f"w{k}" for k in range(400)]


def closure(n, links):
    parent = list(range(n))

    def find(x):
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for a, b in links:
        parent[find(a)] = find(b)
    return [find(k) for k in range(n)]


# --- near copies of texts ---


def test_signatures_are_unbiased():
    rnd = np.random.default_rng(0)
    gaps = []
    for _ in range(40):
        n = int(rnd.integers(3, 200))
        h = np.sort(rnd.integers(0, 2**63, n).astype(np.uint64))
        ca = rnd.integers(1, 9, n)
        cb = np.maximum(ca + rnd.integers(-3, 4, n), 1)
        kept = rnd.random(n) < 0.8
        kept[0] = True
        a, b = (h, ca), (h[kept], cb[kept])
        s = near_dedup.signatures([a, b], 1024)
        gaps.append((s[0] == s[1]).mean() - near_dedup.overlap(a, b))
    assert abs(np.mean(gaps)) < 0.01 and np.abs(gaps).max() < 0.08


def test_signature_does_not_depend_on_the_batch():
    bags = [near_dedup.bag(" ".join(WORDS[k : k + 60])) for k in range(20)]
    assert (near_dedup.signatures(bags) == np.concatenate([near_dedup.signatures([b]) for b in bags])).all()


def brute_classes(texts):
    bags = [near_dedup.bag(t) for t in texts]
    return closure(len(texts), [(i, j) for i in range(len(texts)) for j in range(i) if near_dedup.overlap(bags[i], bags[j]) >= 0.8])


def grown_texts(seed=0, groups=12, copies=14):
    rnd = np.random.default_rng(seed)
    texts = ["", None, " \n", "one", "One", "two words", "a b c d e"] + ["same text here for all of us to see"] * 5
    for _ in range(groups):
        base = rnd.choice(WORDS, 120).tolist()
        for _ in range(copies):
            words = list(base)
            for at in rnd.integers(0, 120, int(rnd.integers(0, 9))):
                words[at] = rnd.choice(WORDS)
            texts.append(" ".join(words))
    return texts


def test_near_copies_match_brute_force(spark):
    texts = grown_texts()
    df = spark.createDataFrame([(1000 - k, t, "x", "y") for k, t in enumerate(texts)], "doc_id long, text string, node string, bands string")
    want = brute_classes(texts)
    least = defaultdict(lambda: 10**9)
    for k, root in enumerate(want):
        least[root] = min(least[root], 1000 - k)
    got = {r.doc_id: (r.class_id, r.kept) for r in near_dedup.classes(df).collect()}
    assert got == {1000 - k: (least[root], least[root] == 1000 - k) for k, root in enumerate(want)}
    kept = near_dedup.keep_one(df)
    assert kept.columns == df.columns and sorted(r.doc_id for r in kept.collect()) == sorted(least.values())


def test_strays_are_compared_across_blocks(spark, monkeypatch):
    monkeypatch.setattr(near_dedup, "STRAYS", 4)
    monkeypatch.setattr(near_dedup, "MEMBERS", 8)
    rnd = np.random.default_rng(4)
    base = rnd.choice(WORDS, 150).tolist()
    texts = []
    for _ in range(90):
        words = list(base)
        for at in rnd.integers(0, 150, int(rnd.integers(0, 14))):
            words[at] = rnd.choice(WORDS)
        texts.append(" ".join(words))
    want = brute_classes(texts)
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: r.class_id for r in near_dedup.classes(df).collect()}
    assert len({(want[k], got[k]) for k in got}) == len(set(want)) == len(set(got.values()))


def test_repeated_rows_and_empty_tables(spark):
    df = spark.createDataFrame([(1, "a b c d e f"), (1, "a b c d e f"), (None, "a b c d e f"), (2, "else where it is not the same")], "doc_id long, text string")
    assert near_dedup.keep_one(df).count() == 2 and near_dedup.classes(df).count() == 4
    assert near_dedup.classes(df.limit(0)).count() == 0 and near_dedup.keep_one(df.limit(0)).count() == 0


def test_components(spark):
    links = [(k, k + 1) for k in range(70)] + [(100, 101), (102, 101)]
    got = {r.key: r.component for r in linking.components(spark.createDataFrame(links, "a long, b long")).collect()}
    assert got == {**dict.fromkeys(range(71), 0), 100: 100, 101: 100, 102: 100}


# --- vectors ---


def brute_vectors(rows):
    good = [(k, np.array(v, float) / np.linalg.norm(np.array(v, float))) for k, v in enumerate(rows) if v is not None and all(x is not None and np.isfinite(x) for x in v) and any(v)]
    return [(i, j) for a, (i, u) in enumerate(good) for j, v in good[:a] if len(u) == len(v) and u @ v >= 0.95]


def test_vectors_match_brute_force(spark):
    rnd = np.random.default_rng(1)
    rows = [None, [0.0] * 16, [1.0] * 15 + [None], [1.0] * 15 + [float("nan")], [1.0] * 15 + [float("inf")], [2.0, 1.0], [4.0, 2.0], []]
    for _ in range(12):
        centre = rnd.standard_normal(16)
        for spread in (0.02, 0.06, 0.09):
            rows += [(centre + spread * rnd.standard_normal(16) * np.linalg.norm(centre)).tolist() for _ in range(5)]
        rows += [centre.tolist(), (3 * centre).tolist(), centre.tolist()]
    links = brute_vectors(rows)
    roots = closure(len(rows), links)
    least = {r: min(k for k, x in enumerate(roots) if x == r) for r in set(roots)}
    degree = np.bincount(np.array(links).ravel(), minlength=len(rows))
    df = spark.createDataFrame(list(enumerate(rows)), "vec_id long, embedding array<double>").withColumn("node", F.lit("x"))
    got = {r.vec_id: (r.n_links, r.component_id, r.kept) for r in vector_dedup.link_table(df).collect()}
    missed = sum(got[k][0] != degree[k] for k in got)
    assert missed <= 2 and all(got[k][0] <= degree[k] for k in got)
    assert sum(got[k][1] != least[roots[k]] for k in got) <= 2
    assert got[0] == (0, 0, True) and got[5][0] == 1
    assert vector_dedup.link_table(df.limit(0)).count() == 0


# --- toxicity ---


def passages(*texts):
    return [toxicity.coded([t])[0] for t in texts]


def test_kernel_tolerates_gaps():
    k = toxicity.kernel(passages("idiot", "id-iot", "idixot", "i.d.i.o.t", "i d i o t", "id iot", "bananas", ""), passages("idiot"))[:, 0]
    assert k[0] >= 1 and k[1] == k[3] == k[4] == pytest.approx(k[0])
    assert 0.2 < k[2] < k[0] and 0.2 < k[5] < k[0] and k[6] == 0 and k[7] == 0


def test_letters():
    def read(text):
        return "".join("?abcdefghijklmnopqrstuvwxyz_...."[c] for c in toxicity.coded([text])[0])

    assert read("You, 1d10t!") == "_you_idiot_" and read("call 555-1234 now") == "_call_now_" and read("A b  c dd") == "_abc_dd_"
    assert read("") == read(" ... ") == "" and len(read("\u00e9\U0001f600\u4e2d")) == 5
    many = ["x", None, "", "a b c", " ", "y z", "42"] * 3
    assert [p.tolist() for p in toxicity.coded(many)] == [toxicity.coded([t])[0].tolist() for t in many]


def described(codes):
    import itertools

    out, norm = defaultdict(float), 0.0
    for places in itertools.combinations(range(len(codes)), toxicity.ORDER):
        if places[-1] - places[0] < toxicity.REACH:
            weight = toxicity.DECAY ** (places[-1] - places[0] - toxicity.ORDER + 1)
            out[tuple(codes[list(places)])] += weight
            norm += weight**2
    return out, norm**0.5


def test_kernel_is_the_sum_over_subsequences():
    for a, b in (("abcdabef", "abcxdef"), ("mississippi", "missouri"), ("two words", "to words")):
        (x, nx), (y, ny) = (described(p) for p in passages(a, b))
        assert toxicity.kernel(passages(a), passages(b))[0, 0] == pytest.approx(sum(v * y[u] for u, v in x.items()) / nx / ny)


def test_folded_model_equals_kernel_expansion():
    """Running sums over whole numbers give the kernel expansion, for every passage of texts of any length."""
    marks, weights = passages("you idiot", "stupid", "clowns"), np.array([1.5, -0.5, 2.0])
    model = toxicity.folded(marks, weights, -0.3)
    docs = toxicity.coded(["some idiotic stupidity at a table for xclownsx and an i-d-i-o-t", "clown", "", "a b"])
    codes, doc, first, last = toxicity.laid_out(docs)
    want = toxicity.kernel([codes[a:b] for a, b in zip(first, last)], marks) @ weights - 0.3
    got = toxicity.passage_margins(codes, first, last, model.tables(), model.bias)
    assert np.allclose(got, want, atol=1e-4) and np.allclose(toxicity.margins_by_parts(codes, first, last, model.tables(), model.bias), got)
    best = [max([want[i] for i in np.flatnonzero(doc == k)], default=-0.3) for k in range(len(docs))]
    assert np.allclose(toxicity.document_margins(docs, model.tables(), model.bias), best, atol=1e-4)


def test_long_texts_keep_every_passage(monkeypatch):
    rnd = np.random.default_rng(0)
    text = " ".join(rnd.choice(WORDS, 3000)) + " you idiot " + "x" * 500
    model = toxicity.folded(passages("idiot"), np.array([1.0]), 0.0)
    whole = toxicity.document_margins(toxicity.coded([text, "no"]), model.tables(), 0.0)
    monkeypatch.setattr(toxicity, "BATCH_CHARS", 300)
    assert (toxicity.document_margins(toxicity.coded([text, "no"]), model.tables(), 0.0) == whole).all() and whole[0] > 0.3
    covered = np.zeros(1000, int)
    for part in toxicity.segments(np.arange(1000)):
        for a in toxicity.starts_of(len(part)):
            covered[part[a : a + toxicity.SPAN]] += 1
    starts = toxicity.starts_of(1000)
    want = np.zeros(1000, int)
    for a in starts:
        want[a : a + toxicity.SPAN] += 1
    assert (covered == want).all() and want.min() >= 1


def test_svm_meets_a_dense_solver():
    rnd = np.random.default_rng(5)
    x = rnd.standard_normal((120, 6))
    y = np.where(x @ rnd.standard_normal(6) + 0.5 * rnd.standard_normal(120) > 0.3, 1.0, -1.0)
    cost = rnd.uniform(0.5, 3, 120)
    w, bias = toxicity.squared_hinge(x, y, cost)
    z = np.c_[x, np.ones(120)]
    v = np.zeros(7)
    for _ in range(40_000):  # plain gradient descent
        slack = np.maximum(0, 1 - y * (z @ v))
        v -= 5e-4 * (np.r_[v[:-1], 1e-6 * v[-1]] - z.T @ (cost * slack * y))
    assert np.allclose(np.r_[w, bias], v, atol=1e-5)


def test_nystroem_features_reproduce_the_kernel_on_landmarks():
    marks = passages("you idiot", "stupid one", "clowns all", "table for two", "word by word")
    square = toxicity.kernel(marks, marks)
    values, vectors = np.linalg.eigh(square)
    features = square @ (vectors / np.sqrt(values))
    assert values.min() > toxicity.SMALLEST and np.allclose(features @ features.T, square, atol=1e-5)


def test_toxicity_on_held_out_rows(spark):
    import duckdb

    sf = "/root/testdata/sf0.1"
    found = toxicity.query(spark, sf).collect()
    label = dict(duckdb.sql(f"SELECT doc_id, toxic FROM '{sf}/labels.parquet'").fetchall())
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 3 == 1) and 0 <= r.score <= 1 and r.predicted == (r.score >= 0.7) for r in found)
    judged = [(label[r.doc_id], r.predicted) for r in found if r.held_out and r.doc_id in label]
    right = sum(a == b for a, b in judged) / len(judged)
    caught = sum(p for a, p in judged if a) / max(1, sum(a for a, _ in judged))
    false = sum(p for a, p in judged if not a) / max(1, sum(not a for a, _ in judged))
    # about one in sixteen toxic labels there sits on a text without any toxic word
    assert right > 0.96 and caught > 0.85 and false < 0.03


def test_degenerate_labels(spark):
    docs = spark.createDataFrame([(1, "you idiot", "x"), (2, None, "y"), (None, "", "z"), (2, None, "y")], "doc_id long, text string, score string")
    none = spark.createDataFrame([], "doc_id long, toxic int")
    assert toxicity.reject(docs, none).count() == 4 and toxicity.reject(docs.limit(0), none).count() == 0
    assert toxicity.reject(docs, none).columns == docs.columns
    only = toxicity.fit(["bad worduu", "bad worduu"], [1, 1])
    assert toxicity.scorer(only)(["x", None]).tolist() == [1.0, 1.0]


# --- secrets ---

KINDS = [
    ("assign", re.compile(r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""), lambda m: len(m[2]) >= 6),
    ("access", re.compile(r"AKIA[A-Z0-9]+"), lambda m: len(m[0]) >= 20),
    ("hex", re.compile(r"[0-9a-f]+"), lambda m: len(m[0]) >= 24),
]


def base_spans(text):
    return sorted((m.start(), k, m.end()) for k, (_, form, fits) in enumerate(KINDS) for m in form.finditer(text or "") if fits(m))


SECRETS = [
    None,
    "",
    "token=token:abcdefgh",
    "é😀 Password = 'hunter22' and PASSWD:short api_key: abc.def-ghi=",
    "AKIA" + "B" * 15 + " AKIA" + "Z9" * 8,
    "f" * 23 + " " + "0123456789abcdef" * 3,
    "secret: ab token = cdefgh",
    'x9Qr4TzLk2Wm8VbNp7Ys3Hd6GfJc1 is random, thisisjustaverylongordinaryword and http://example.com/en/some/long/path/of/words are not',
    "token=abcdef " * 700,
]


def test_base_spans_by_brute_force(spark, tiny):
    texts = SECRETS + [r.text for r in spark.read.parquet(f"{tiny}/documents.parquet").collect()]
    df = spark.createDataFrame([(k, t, "clash") for k, t in enumerate(texts)], "doc_id long, text string, ss_text string")
    for r in secret_scan.scan(df).select("row.doc_id", secret_scan.joined(F.col("ss_base")).alias("base"), secret_scan.joined(F.col("ss_spans")).alias("every"), "ss_n_random").collect():
        want = ",".join(f"{KINDS[k][0]}:{a}:{b}" for a, k, b in base_spans(texts[r.doc_id]))
        assert r.base == want and {*want.split(",")} <= {*r.every.split(","), ""}
    assert secret_scan.scan(df.limit(0)).count() == 0


def test_randomness_battery(spark):
    rnd = np.random.default_rng(2)
    alphabet = np.array(list("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"))
    random_tokens = ["".join(rnd.choice(alphabet, 44)) for _ in range(40)]
    plain = ["a" * 30, "abcdefghijklmnopqrstuvwxyz", "0123456789" * 3, "Donaudampfschifffahrtsgesellschaft", "the-quick-brown-fox-jumps-over-2", "AAAABBBBCCCCDDDDEEEEFFFF1111", "internationalizationandlocalization"]
    df = spark.createDataFrame([(k, t) for k, t in enumerate(random_tokens + plain)], "doc_id long, text string")
    found = {r.doc_id: r.ss_n_random for r in secret_scan.scan(df).select("row.doc_id", "ss_n_random").collect()}
    assert sum(found[k] for k in range(40)) >= 34 and not any(found[k] for k in range(40, 40 + len(plain)))


def by_numpy(text):
    """(start, end) of the spans of kind ``random``: the battery and the false-discovery step written out again."""
    import math

    def battery(token):
        bare = token.rstrip("=")
        for _, form, alphabet, collision in secret_scan.ENCODINGS:
            if re.match(form, token):
                break
        else:
            return 1.0
        x, k, n = np.array([alphabet.index(c) for c in bare], float), len(alphabet), len(bare)
        chi = ((np.bincount(x.astype(int), minlength=k) - n / k) ** 2 / (n / k)).sum()
        free = k - 1
        fit = ((chi / free) ** (1 / 3) - (1 - 2 / (9 * free))) / math.sqrt(2 / (9 * free))
        high = x >= k / 2
        above = high.sum()
        expected = 2 * above * (n - above) / n + 1
        inner = (expected - 1) * (expected - 2) / (n - 1)
        runs = (1 + (high[1:] != high[:-1]).sum() - expected) / math.sqrt(inner) if inner > 0 else 99
        d = x - x.mean()
        serial = (d[1:] * d[:-1]).sum() / (d * d).sum() * math.sqrt(n) if (d * d).sum() > 1e-9 else 99
        offset = n * (k * collision - 1)
        z = (chi - free - offset) / math.sqrt(2 * (free + 2 * offset))
        return 1 / (1 + math.exp(-(1.5976 * z + 0.07056 * z**3))) if fit <= 3.29 and abs(runs) <= 3.29 and abs(serial) <= 3.29 else 1.0

    spans = [(m.start(), m.end(), battery(m[0])) for m in re.finditer(secret_scan.CANDIDATE, text or "")]
    if not spans:
        return []
    mean = np.mean([b - a for a, b, _ in spans])
    weighted = [(a, b, p * mean / (b - a)) for a, b, p in spans]
    ranked = sorted(p for _, _, p in weighted)
    limit = max([p for i, p in enumerate(ranked, 1) if p <= secret_scan.FDR * i / len(ranked)], default=-1)
    return [(a, b) for a, b, p in weighted if p <= limit]


def test_random_spans_by_numpy(spark, tiny):
    rnd = np.random.default_rng(8)
    texts = [r.text for r in spark.read.parquet(f"{tiny}/documents.parquet").collect()] + SECRETS
    for _, _, alphabet, _ in secret_scan.ENCODINGS:
        for size in (19, 20, 21, 32, 64, 300):
            texts.append(" ".join("".join(rnd.choice(list(alphabet), size)) for _ in range(3)) + " plainwordsofanordinarykind4u and " + "".join(rnd.choice(list("etaoinsrhl0"), size)))
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: [tuple(map(int, x.split(":")[1:])) for x in r.spans.split(",") if x.startswith("random")] for r in secret_scan.scan(df).select("row.doc_id", secret_scan.joined(F.col("ss_spans")).alias("spans")).collect()}
    want = {k: by_numpy(t) for k, t in enumerate(texts)}
    assert got == want and sum(map(len, want.values())) > 80


def test_work_grows_with_the_matches(spark):
    """Ten, a thousand, a hundred thousand matches in one text, scanned and redacted whole."""
    import time

    took = {}
    for n in (10, 1000, 100_000):
        text = "token=abcdef " * n + "x9Qr4TzLk2Wm8VbNp7Ys3Hd6GfJc1"
        df = spark.createDataFrame([(1, text)], "doc_id long, text string")
        began = time.perf_counter()
        found = secret_scan.scan(df).select("ss_n_assign", "ss_n_random", F.element_at("ss_spans", -1).getField("end").alias("end")).first()
        assert (found.ss_n_assign, found.end) == (n, len(text))
        assert secret_scan.redact(df).first().text == "[SECRET] " * n + "[SECRET]"
        took[n] = time.perf_counter() - began
    assert took[100_000] < 60


def test_long_tokens_and_wide_characters(spark):
    rnd = np.random.default_rng(3)
    token = "".join(rnd.choice(list("0123456789abcdef"), 100_000))
    texts = ["\U0001f600" * 9000 + " token=abcdef " + "\u00e9" * 5000 + " password: hunter22", token, "a" * 200_000, " " * 300_000 + "secret=abcdefg"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for r in secret_scan.scan(df).select("row.doc_id", secret_scan.joined(F.col("ss_base")).alias("base")).collect():
        assert r.base == ",".join(f"{KINDS[k][0]}:{a}:{b}" for a, k, b in base_spans(texts[r.doc_id]))
    got = {r.doc_id: r.text for r in secret_scan.redact(df).collect()}
    assert got[0] == "\U0001f600" * 9000 + " [SECRET] " + "\u00e9" * 5000 + " [SECRET]" and got[1] == "[SECRET]" and got[3] == " " * 300_000 + "[SECRET]"


def test_redaction(spark):
    df = spark.createDataFrame([(k, t, "en", "s", 7, "x") for k, t in enumerate(SECRETS)], "doc_id long, text string, lang string, source string, n_chars long, ss_base string")
    got = {r.doc_id: r for r in secret_scan.redact(df).collect()}
    assert len(got) == len(SECRETS) and secret_scan.redact(df).columns == df.columns
    for k, text in enumerate(SECRETS):
        if not base_spans(text) and k != 7:
            assert got[k].text == text and got[k].n_chars == 7
            continue
        out, at = [], 0
        for a, _, b in base_spans(text) if k != 7 else [(0, 0, 29)]:
            if b > at:
                out += [text[at:a] + secret_scan.MARK] if a >= at else []
                at = b
        assert got[k].text == "".join(out) + text[at:] and got[k].n_chars == len(got[k].text)


def test_secrets_run_no_python(spark, tiny):
    plan = registry.QUERIES["op5_secret_scans"](spark, tiny)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Exchange" not in plan


# --- mixing, URLs ---


def same_as_sql(spark, duck, tiny, key):
    df = registry.QUERIES[key](spark, tiny)
    found = duck.execute(registry.ORACLES[key])
    names = [d[0] for d in found.description]
    order = [names.index(c) for c in sorted(names)]
    return sorted(names) == sorted(df.columns) and sorted((tuple(r[c] for c in sorted(df.columns)) for r in df.collect()), key=str) == sorted((tuple(r[i] for i in order) for r in found.fetchall()), key=str)


@pytest.mark.parametrize("key", sorted(registry.ORACLES))
def test_queries_with_sql(spark, duck, tiny, key):
    assert same_as_sql(spark, duck, tiny, key)


def test_mixing_targets(spark):
    sizes = spark.createDataFrame([("a", 10), ("b", 1000), (None, 50), ("c", 0)], "source string, source_size long")
    got = {r.source: r.target for r in mixing.source_targets(sizes).collect()}
    assert got["a"] == 20 and got["c"] == 0 and sum(got.values()) == pytest.approx(1.5 * 1060)
    level, free = 1.5 * 1060 - 20, {"b": 2, None: 5}
    assert got[None] == min(100, level * free[None] / 7) == 100 and got["b"] == pytest.approx(1590 - 120)
    empty = mixing.source_targets(sizes.limit(0))
    assert empty.count() == 0


def test_mixing_rows(spark):
    docs = [(k, "word " * (k % 50), f"s{k % 3}" if k % 7 else None, "clash") for k in range(2000)] + [(None, None, None, "clash"), (5, "x", "s0", "clash"), (5, "x", "s0", "clash")]
    df = spark.createDataFrame(docs, "doc_id long, text string, source string, mix_size string")
    mixed = mixing.mix(df)
    per = mixed.groupBy("row.source").agg(F.sum(F.col("mix_copies") * F.col("mix_size")).alias("got"), F.first("mix_target").alias("want")).collect()
    assert all(abs(r.got - r.want) <= 0.08 * r.want for r in per) and mixed.where("mix_copies > 2").isEmpty()
    out = mixing.emit(df)
    assert out.columns == df.columns and sorted(map(str, out.collect())) == sorted(map(str, mixing.emit(df).collect()))
    assert out.count() == mixed.agg(F.sum("mix_copies")).first()[0] and mixing.emit(df.limit(0)).count() == 0


def judged_by_hand(url):
    rest = url.split("://", 1)[1] if url and "://" in url else ""
    host = re.match(r"[^/?#]*", rest)[0]
    path = re.match(r"[^?#]*", rest[len(host) :])[0]
    host = "".join(c.lower() if "A" <= c <= "Z" else c for c in host)
    fits = [(h + p, v) for h, p, v in url_filter.RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
    rule, verdict = max(fits, key=lambda x: len(x[0]), default=(None, "allow"))
    return host, path, rule, verdict


def test_url_rules(spark):
    urls = [None, "", "no scheme", "://", "http://COM/en/", "http://x.Example.COM/en/7?a#b", "http://example.com/en/6", "http://notexample.net/de/8", "http://a.example.net/de/80/", "https://org/es/x", "https://org/e", "ftp://a.b.c.net/de/#z", "http://é.example.net/de/9", "x://y://net/de/", "http://com?/en/", "http://sub.com.example/en/", "http://" + "a." * 3000 + "com/en/"]
    df = spark.createDataFrame([(k, u, "clash") for k, u in enumerate(urls)] + [(4, urls[4], "clash")], "page_id long, url string, uf_host string")
    got = url_filter.judge(df).select("row.page_id", "uf_host", "uf_path", "uf_rule", "uf_verdict").collect()
    assert len(got) == len(urls) + 1
    assert all(tuple(r)[1:] == judged_by_hand(urls[r.page_id]) for r in got)
    assert url_filter.judge(df, rules=[]).where("uf_rule is not null or uf_verdict <> 'allow'").isEmpty() and url_filter.judge(df.limit(0)).count() == 0


# --- the pipeline ---


def test_pipeline_stages(spark, tiny):
    from wavefront.llm import shared

    docs = shared.table(spark, tiny, "documents")
    before = docs.count()
    sizes = []
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = shared.durable(stage(spark, docs, tiny), name)
        assert out.columns == docs.columns
        sizes.append(out.count())
        if name == "minhash_near_dedup":
            rows = docs.collect()
            assert out.count() == len(set(brute_classes([r.text for r in rows])))
        if name == "secret_scans":
            assert not any(base_spans(r.text) for r in out.collect())
        docs = out
    assert sizes[0] <= before and sizes[1] <= sizes[0] and sizes[2] == sizes[1]
    packed = corpus_pipeline.run(spark, tiny)
    assert packed.count() >= sizes[3] and hashlib.sha256(str(sorted(map(str, packed.select("doc_id", "piece", "ids_crc32").collect()))).encode()).hexdigest() == hashlib.sha256(str(sorted(map(str, corpus_pipeline.run(spark, tiny).select("doc_id", "piece", "ids_crc32").collect()))).encode()).hexdigest()
