"""Operators against brute force, on small tables with nulls, empty and long texts, repeats and clashing names."""

import hashlib
import math
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from listrank.llm import audio, bpe, common, exact_dedup, html_text, language_model, mixing, near_copies, pii, quality, queries, simhash, url_filter

SMALL = "/root/testdata/sf0.001"
COLUMNS = "doc_id bigint, text string, lang string, source string, n_chars bigint, row string, fp string, key string, copy_no string"
TEXTS = [
    (1, "one two three four five"), (2, "one  two\tthree four five"), (3, None), (4, ""), (5, "One two three four five"),
    (6, "word " * 30_000), (7, "a@b.org and +1 (555) 010-9999"), (7, "a@b.org and +1 (555) 010-9999"), (None, "no id"), (None, None),
    (8, "é ü 😀 1.2.3.4 4111 1111 1111 1111"), (9, " \n\t "), (10, "one two three four five"),
]


@pytest.fixture(scope="module")
def odd(spark):
    rows = [(i, t, "en", "s1" if k % 3 else None, None, "x", "y", "z", "q") for k, (i, t) in enumerate(TEXTS)]
    return spark.createDataFrame(rows, COLUMNS)


@pytest.fixture(scope="module")
def empty(odd):
    return odd.limit(0)


def test_every_operator_takes_an_empty_table(spark, empty):
    labels = spark.createDataFrame([], "doc_id bigint, quality int")
    pages = spark.createDataFrame([], "page_id bigint, url string, html string")
    for made in (
        simhash.near_duplicates(empty), exact_dedup.verdicts(empty), bpe.digests(empty), audio.digests(empty), pii.digests(empty), mixing.mix(empty),
        quality.verdicts(empty, labels), html_text.texts(pages), url_filter.verdicts(pages), language_model.score(empty, steps=2), simhash.keep_one(empty), exact_dedup.keep_first(empty),
    ):
        assert made.count() == 0


def test_bpe_equals_tiktoken(odd):
    import tiktoken

    raw, pattern = bpe.default_vocabulary()
    theirs = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=bpe.load_ranks(raw), special_tokens={})
    own = bpe.Tokenizer(raw, pattern, cache_entries=50)
    for t in ["", " ", "  a", "a  b ", "x\n y  z\t w", "it's they'll", "a" * 4000, "é" * 200 + " 12 3!!", "x\x1c y", "\n\n  \n x", *[t or "" for _, t in TEXTS if t != "word " * 30_000]]:
        assert own.encode(t) == theirs.encode_ordinary(t), t
        assert own.decode(own.encode(t)) == t.encode()
    rows = bpe.digests(odd).collect()
    assert len(rows) == len(TEXTS)
    want = Counter(hashlib.sha256((t or "").encode()).hexdigest() for _, t in TEXTS)
    assert Counter(r["decoded_sha256"] for r in rows) == want
    again = bpe.decode(bpe.encode(odd)).collect()
    assert Counter(bytes(r["decoded"]) for r in again) == Counter((t or "").encode() for _, t in TEXTS)


def test_polynomial_composes():
    poly = exact_dedup.Polynomial(chunk=64)
    a, b = bytes(range(256)) * 3, b"tail" * 50
    assert (poly.join(poly.of(a), poly.of(b), len(b)) == poly.of(a + b)).all()
    assert all(0 <= x < exact_dedup.PRIME for x in poly.of(a))
    long = a * 300
    assert (poly.of(long) == poly.join(poly.of(long[:70_001]), poly.of(long[70_001:]), len(long) - 70_001)).all()
    raw = b" a \t\n b  c \n" * 5
    for at in range(len(raw) + 1):
        assert exact_dedup.normalise(raw[:at]) + exact_dedup.normalise(raw[at:], raw[at - 1] if at else None) == exact_dedup.normalise(raw)


def test_long_texts_are_hashed_slice_by_slice(spark, monkeypatch):
    """Slices of 7 bytes that cut white space and characters: the same marks as in one piece, and groups as brute force has them."""
    texts = [None, "", "a  b\n\n c é ü   d  " * 9, "a b\tc é ü d " * 9, "a  b c é ü   d  " * 9 + "x", "   " * 9, " ", "short", "  \n a long one that ends in blanks \t  ", " a long one that ends in blanks "]
    docs = spark.createDataFrame([(k % 8, t, "z") for k, t in enumerate(texts)], "doc_id bigint, text string, h string")
    columns = ["id", "raw_hash", "fp_a", "fp_b", "n_bytes", "text_sha256"]
    whole = Counter(tuple(r) for r in exact_dedup.fingerprints(docs).select(columns).collect())
    monkeypatch.setattr(exact_dedup, "SLICE", 7)
    cut = exact_dedup.fingerprints(docs)
    assert Counter(tuple(r) for r in cut.select(columns).collect()) == whole and cut.select("row_no").distinct().count() == len(texts)
    flat = Counter(re.sub(r"[\x20\x09-\x0D]+", " ", t or "") for t in texts)
    assert sorted(r["group_size"] for r in exact_dedup.verdicts(docs).collect()) == sorted(n for n in flat.values() for _ in range(n))
    assert exact_dedup.keep_first(docs).count() == len(flat)


@pytest.mark.parametrize("prime,bases", [(exact_dedup.PRIME, exact_dedup.BASES), (3, (2, 2, 2, 2))])
def test_exact_groups(odd, prime, bases):
    """A modulus of 3 makes fingerprints collide: the chunk comparison has to part them."""
    got = exact_dedup.groups(odd, prime=prime, bases=bases).collect()
    flat = [(i, re.sub(r"[\x20\x09-\x0D]+", " ", t or "")) for i, t in TEXTS]
    by = {}
    for i, t in flat:
        by.setdefault(t, []).append(i)
    assert len(got) == len(flat) and sum(r["kept"] for r in got) == len(by)
    for r in got:
        ids = next(ids for t, ids in by.items() if hashlib.sha256(t.encode()).hexdigest() == r["text_sha256"])
        assert r["group_size"] == len(ids) and r["keep_id"] == min((i for i in ids if i is not None), default=None)
    kept = exact_dedup.keep_first(odd)
    assert kept.count() == len(by) and kept.columns == odd.columns


def test_simhash_classes(spark, odd):
    import xxhash

    assert spark.sql("select xxhash64('abc')").first()[0] == np.uint64(xxhash.xxh64_intdigest(b"abc", 42)).astype(np.int64)
    base = "the quick brown fox jumps over the lazy dog near the old river bank today".split()
    rows = [(k, " ".join([*base, *(f"w{j}" for j in range(k % 7))]), "en", "s", 1, "x", "y", "z", "q") for k in range(20, 60)]
    docs = odd.union(spark.createDataFrame(rows, COLUMNS))
    got = simhash.near_duplicates(docs).collect()
    marks = [int(r["fingerprint"], 16) for r in got]
    label = list(range(len(got)))
    changed = True
    while changed:
        changed = False
        for a in range(len(got)):
            for b in range(a):
                if (marks[a] ^ marks[b]).bit_count() <= 3 and label[a] != label[b]:
                    label[a] = label[b] = min(label[a], label[b])
                    changed = True
    least = {}
    for r, k in zip(got, label, strict=True):
        if r["doc_id"] is not None:
            least[k] = min(least.get(k, r["doc_id"]), r["doc_id"])
    assert [r["component_id"] for r in got] == [least.get(k) for k in label]
    kept = simhash.keep_one(docs)
    assert kept.columns == docs.columns and kept.count() == len(set(label))


def test_close_fingerprints_all_link(spark):
    """Random fingerprints with planted neighbours at distance 1 to 4."""
    rng = np.random.default_rng(5)
    seeds = rng.integers(0, 2**63, 200, dtype=np.uint64)
    marks = list(seeds)
    for k, s in enumerate(seeds):
        for d in range(k % 5):
            mask = np.uint64(0)
            for bit in rng.choice(64, d + 1, replace=False):
                mask |= np.uint64(1) << np.uint64(bit)
            marks.append(s ^ mask)
    u = np.unique(np.array(marks, np.uint64))
    parent = list(range(len(u)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in range(len(u)):
        for b in np.nonzero(np.bitwise_count(u[:a] ^ u[a]) <= 3)[0]:
            parent[find(a)] = find(int(b))
    got = {r["fp"]: r["root"] for r in simhash.link_classes(spark.createDataFrame([(int(x),) for x in u.astype(np.int64)], "fp bigint")).collect()}
    mine = [got.get(int(x), int(x)) for x in u.astype(np.int64)]
    theirs = [find(a) for a in range(len(u))]
    assert len(set(zip(mine, theirs, strict=True))) == len(set(mine)) == len(set(theirs))


def test_mixing_rates(spark):
    docs = spark.range(4000).select(F.col("id").alias("doc_id"), F.lit("abc").alias("text"), F.when(F.col("id") % 4 == 0, "a").otherwise("b").alias("source"))
    got = {r["source"]: r["n"] for r in mixing.mix(docs, weights={"a": 3, "b": 1}, by="docs").groupBy("source").agg(F.count("*").alias("n")).collect()}
    assert abs(got["a"] - 3000) < 250 and abs(got["b"] - 1000) < 150
    counts = Counter(r["n_copies"] for r in mixing.mix(docs.where("source = 'a'"), by="docs").select("doc_id", "n_copies").distinct().collect())
    assert abs(counts[1] / 1000 - math.exp(-1)) < 0.06 and abs(counts[2] / 1000 - math.exp(-1) / 2) < 0.05
    assert mixing.mix(docs, weights={}).count() == 0


def test_mixing_takes_odd_rows(odd):
    assert set(odd.columns) <= set(mixing.mix(odd).columns)


def luhn(s):
    return sum(sum(divmod(2 * int(c), 10)) if k % 2 else int(c) for k, c in enumerate(reversed(s))) % 10 == 0


def test_base_spans(spark):
    email = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
    ip = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
    card = re.compile(r"[0-9]([\x20-]?[0-9])+")
    phone = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
    texts = ["a@b-c.d%x@y.z and q@@w.e 1.2.3.4.5 256.1.1.1 001.2.3.255", "4111 1111 1111 1111, 4111-1111-1111-1112 5500000000000004x +49 (30) 123-4567 8", "é@ü.de 😀 foo.bar@ex.co.uk, +1 (555) 010-9999.", "1 " * 3000, "a" * 5000 + "@b.c", "+1" + "2 " * 500, "1.2" * 300, "9" * 5000, "a.b@c" + ".d" * 2000, "", None]

    def base(x):
        digits = lambda m: re.sub("[^0-9]", "", m.group())
        out = [(m.start(), 0, m.end()) for m in email.finditer(x)]
        out += [(m.start(), 1, m.end()) for m in ip.finditer(x) if all(int(p) <= 255 for p in m.group().split("."))]
        out += [(m.start(), 2, m.end()) for m in card.finditer(x) if 14 <= len(digits(m)) <= 19 and luhn(digits(m))]
        out += [(m.start(), 3, m.end()) for m in phone.finditer(x) if 10 <= len(digits(m)) <= 15]
        return ",".join(f"{pii.KINDS[k]}:{a}:{b}" for a, k, b in sorted(out))

    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    got = {r["doc_id"]: r for r in pii.digests(docs).collect()}
    for k, t in enumerate(texts):
        assert got[k]["base_sha256"] == hashlib.sha256(base(t or "").encode()).hexdigest(), t
        assert set(filter(None, base(t or "").split(","))) <= set(got[k]["spans"].split(","))


def test_reliabilities_follow_the_votes():
    counts = {(0, (1, 1, 1, 1)): 90, (0, (-1, -1, 0, -1)): 90, (0, (1, -1, 0, 1)): 10, (0, (-1, 1, 0, -1)): 10}
    share, table = pii.reliabilities(counts)[0]
    assert 0.4 < share < 0.6 and table[0][1][1] > 0.8 and table[0][0][-1] > 0.8
    weights = pii.span_classifier(counts)[0]
    assert weights[1][0, 1] > 0 > weights[1][0, -1]


def test_html():
    assert html_text.main_text("") == ""
    page = "<html><body><nav><a href=x>menu</a></nav><article><h1>Title &amp; more</h1><p>first  line of\n text <a href=y>with link</a><p>second one<div class='ad'>buy this now</div><p>third line here</article><div id=comments><p>nice post</div><footer>foot &copy;</footer>"
    assert html_text.main_text(page) == "Title & more\nfirst line of text with link\nsecond one\nthird line here"
    assert html_text.best_run([-1, 2, -1, 3, -9, 4]) == (1, 4) and html_text.best_run([-1.0]) == (0, 0)


def test_url_rules(spark):
    urls = ["http://a.example.net/en/x", "https://example.net/de/", "http://example.com/de/1?x#y", "ftp://B.ORG/fr/9", "http://x.net", None, "no url", "http://casino-win.example.org/", "http://net/", "http://x.example.com/de", "http://a.net?u=/en/"]
    got = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in url_filter.verdicts(spark.createDataFrame(list(enumerate(urls)), "page_id bigint, url string")).collect()}
    assert [got[k][2:] for k in range(len(urls))] == [("example.net/en/", "allow"), ("net/", "block"), ("example.com/de/", "block"), ("org/fr/", "allow"), (None, "allow"), (None, "allow"), (None, "allow"), (None, "block"), ("net/", "block"), (None, "allow"), (None, "allow")]
    assert got[2][:2] == ("example.com", "/de/1") and got[10][:2] == ("a.net", "")


def test_audio(odd):
    assert len(audio.LAWS[audio.MU_LAW]) == 256 and audio.LAWS[audio.MU_LAW][0xFF] == 0 and audio.LAWS[audio.MU_LAW][0] == -32124 and audio.LAWS[audio.A_LAW][0xD5] == 8
    block = bytes([100, 0, 5, 0]) + bytes([0x17, 0x8F] * 16)
    value, index, want = 100, 5, [100]
    for byte in block[4:]:
        for code in (byte & 15, byte >> 4):
            step = int(audio.STEPS[index])
            diff = (step >> 3) + (step if code & 4 else 0) + (step >> 1 if code & 2 else 0) + (step >> 2 if code & 1 else 0)
            value = max(-32768, min(32767, value + (-diff if code & 8 else diff)))
            index = max(0, min(88, index + int(audio.MOVES[code])))
            want.append(value)
    assert audio.decode_adpcm(block * 3).tolist() == [want] * 3
    for law in (audio.MU_LAW, audio.A_LAW):
        assert audio.read_riff(audio.riff(b"abc", law)) == (law, 8000, b"abc")
    rows = audio.store(odd).collect()
    assert Counter(bytes(r["payload"]) for r in rows) == Counter(audio.payload_of((t or "").encode()) for _, t in TEXTS)
    assert all(len(r["pcm"]) == 4 * len(r["payload"]) for r in rows)


def test_marginals_equal_enumeration():
    rng = np.random.default_rng(1)
    lengths = np.array([1, 4, 3, 1])
    bad, step = rng.normal(size=9), rng.normal(size=(2, 2))
    p, _, _ = quality.marginals(bad, lengths, step)
    at = 0
    for n in lengths:
        mass, hit = 0.0, np.zeros(n)
        for code in range(2**n):
            y = [(code >> k) & 1 for k in range(n)]
            s = math.exp(sum(bad[at + k] * y[k] for k in range(n)) + sum(step[y[k], y[k + 1]] for k in range(n - 1)))
            mass, hit = mass + s, hit + s * np.array(y)
        assert np.allclose(p[at : at + n], hit / mass)
        at += n


def test_quality_on_held_out_documents(spark, odd):
    docs, labels = common.table(spark, "/root/testdata/sf0.01", "documents"), common.table(spark, "/root/testdata/sf0.01", "labels")
    rows = quality.verdicts(docs, labels).join(labels, "doc_id").where("held_out").collect()
    assert len(rows) > 40 and np.mean([r["predicted"] == r["quality"] for r in rows]) > 0.95
    kept = quality.keep_good(odd, labels)
    assert kept.columns == odd.columns
    alone = quality.verdicts(odd.select("doc_id", "text"), labels.limit(0)).collect()
    assert {r["score"] for r in alone} == {0.5}


def test_language_model(spark, odd):
    docs = common.table(spark, SMALL, "documents").select("doc_id", "text").union(odd.select("doc_id", "text"))
    texts = [(r["doc_id"], r["text"] or "") for r in docs.collect()]
    held = lambda i: zlib.crc32(("" if i is None else str(i)).encode()) % 7 == 2
    seen = Counter()
    for i, t in texts:
        if not held(i):
            seen.update([*t.encode().lower().split(), b"\n"])
    n, v = sum(seen.values()), len(seen)
    got = language_model.score(docs, steps=20).collect()
    want = sorted((("" if i is None else str(i)), len(t.encode().split()) + 1, round(sum(math.log10((seen[w] + 1) / (n + v + 1)) for w in [*t.encode().lower().split(), b"\n"]), 5)) for i, t in texts)
    assert sorted((("" if r["doc_id"] is None else str(r["doc_id"])), r["n_tokens"], round(r["base_score"], 5)) for r in got) == want
    assert all(r["train_tokens"] == n and r["score"] < 0 and r["held_out"] == held(r["doc_id"]) for r in got)


def test_windows_score_each_id_once():
    lengths = np.array([1, 16, 17, 40])
    ids = np.arange(lengths.sum())
    inputs, targets, valid, first, text = language_model.windows(ids, lengths, 999)
    assert sorted(targets[valid].tolist()) == ids.tolist()
    assert first.sum() == 4 and (inputs[first, 16] == 999).all()
    # the input at a position is the id before it
    later = inputs[:, 17:][valid[:, 1:]]
    assert (later == targets[:, 1:][valid[:, 1:]] - 1).all()


def test_future_does_not_matter():
    rng = np.random.default_rng(0)
    ids = rng.integers(0, 50, 40)
    m = language_model.fit([ids.tolist()] * 3, np.bincount(ids, minlength=60).astype(float), 59, steps=3)
    before = language_model.score_ids(m, ids[:20], np.array([20]), 59)[0]
    both = language_model.score_ids(m, np.concatenate([ids[:20], ids]), np.array([20, 40]), 59)
    assert abs(both[0] - before) < 1e-3


def test_pipeline_stages(spark, odd):
    import corpus_pipeline

    docs = odd
    for _, stage in corpus_pipeline.STAGES[:-1]:
        docs = common.materialise(stage(spark, docs, SMALL))
        assert docs.columns == odd.columns
    assert set(queries.queries()) >= {"pipeline", "op1_language_model"} and queries.oracle_sql()
    assert corpus_pipeline.encoding_stage(spark, docs, SMALL).count() == docs.count()


def test_near_stage_keeps_what_brute_force_keeps(spark):
    """Variants of base texts at similarities around the bound; repeated ids with different texts; short and blank texts."""
    import corpus_pipeline

    rng = np.random.default_rng(3)
    rows = [(1, "a b"), (2, "A  b"), (3, None), (4, " "), (None, "lone words of no id here"), (None, "lone words of  no id here"), (5, "one text of id five"), (5, "and quite another text of id five")]
    for b in range(12):
        base = [f"w{x}" for x in rng.integers(0, 5000, 120)]
        rows.append((100 * b + 10, " ".join(base)))
        for k in range(1, 9):
            other = list(base)
            for at in rng.choice(120, k, replace=False):
                other[at] = f"new{b}x{k}x{at}"
            rows.append((100 * b + 10 + k, " ".join(other)))
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    sets = [set(near_copies.shingles((t or "").encode()).tolist()) for _, t in rows]
    label = list(range(len(rows)))
    pairs = [(a, b) for a in range(len(rows)) for b in range(a) if len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b])]
    for a, b in pairs:
        label = [label[b] if x == label[a] else x for x in label]
    least = {}
    for (i, _), k in zip(rows, label, strict=True):
        least[k] = min(least.get(k, math.inf), math.inf if i is None else i)
    want = Counter(None if i == math.inf else i for i in least.values())
    got = corpus_pipeline.near_stage(spark, docs, SMALL)
    assert got.columns == docs.columns
    assert Counter(r["doc_id"] for r in got.collect()) == want
    assert sum(want.values()) < simhash.keep_one(docs).count()


def test_mixing_takes_a_tiny_source_beside_a_huge_one(spark):
    """Rates above 600 are sums of draws, with the mean and variance of the whole rate; other sources draw as ever."""
    docs = spark.range(200).select(F.col("id").alias("doc_id"), F.lit("abc").alias("text"), F.when(F.col("id") < 100, None).otherwise("b").alias("source"))
    got = mixing.mix(docs, weights={"b": 1}, total=200, by="docs").count()
    rates = spark.createDataFrame([(i, r) for i in range(300) for r in (1500.0, 600.5, 600.0, 0.5)], "id long, rate double")
    drawn = rates.withColumn("n", mixing.drawn_copies(F.col("rate"), 7, F.col("id"))).groupBy("rate").agg(F.avg("n").alias("m"), F.var_samp("n").alias("v")).collect()
    for r in drawn:
        assert abs(r["m"] - r["rate"]) < 5 * math.sqrt(r["rate"] / 300) and 0.6 < r["v"] / r["rate"] < 1.5
    assert 100 < got < 300
    huge = docs.select("doc_id", "source", F.when(F.col("doc_id") == 0, None).when(F.col("doc_id") < 100, F.lit(None)).otherwise(F.repeat(F.lit("x"), 90_000_000 // 100)).alias("text")).where("doc_id = 0 or doc_id >= 100")
    high = {r["source"]: r["rate"] for r in mixing.rates(huge, weights=None, smoothing=0.5).collect()}
    assert high[None] > 600
    n = mixing.mix(huge, smoothing=0.5).where("source is null").count()
    assert abs(n - high[None]) < 6 * math.sqrt(high[None])


def poisson(draw, rate):
    term = total = math.exp(-rate)
    n = 0
    while draw >= total:
        n += 1
        term *= rate / n
        total += term
    return n


def test_each_stage_keeps_the_rows_of_plain_python(spark, odd):
    """Rows, not only their number: quality, exact copies, copies drawn in the mix, and ids against their text."""
    import corpus_pipeline
    import tiktoken

    labels = common.table(spark, SMALL, "labels")
    docs = odd.union(common.table(spark, SMALL, "documents").limit(150).select((F.col("doc_id") + 1000).alias("doc_id"), *odd.columns[1:5], *[F.lit("x").alias(c) for c in odd.columns[5:]]))
    good = corpus_pipeline.quality_stage(spark, docs, SMALL).select("doc_id", "text").collect()
    keep = {r["doc_id"]: r["predicted"] for r in quality.verdicts(docs, labels).collect()}
    texts = docs.select("doc_id", "text").collect()
    named = lambda rows: Counter(tuple(r) for r in rows if r["doc_id"] is not None)
    assert named(good) == named(r for r in texts if keep[r["doc_id"]])
    exact = corpus_pipeline.exact_stage(spark, docs, SMALL).select("doc_id", "text").collect()
    least = {}
    for i, t in texts:
        least.setdefault(re.sub(r"[\x20\x09-\x0D]+", " ", t or ""), []).append(math.inf if i is None else i)
    assert Counter(math.inf if r["doc_id"] is None else r["doc_id"] for r in exact) == Counter(min(v) for v in least.values())
    rate = {r["source"]: r["rate"] for r in mixing.rates(docs).collect()}
    uniform = lambda i: int(hashlib.md5(f"{mixing.SEED}:{'null' if i is None else i}".encode()).hexdigest()[:13], 16) / 2**52
    want = Counter()
    for r in docs.collect():
        want[r["doc_id"], r["text"]] += poisson(uniform(r["doc_id"]), rate[r["source"]])
    assert Counter(tuple(r) for r in corpus_pipeline.mixing_stage(spark, docs, SMALL).select("doc_id", "text").collect()) == +want
    raw, pattern = bpe.default_vocabulary()
    theirs = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=bpe.load_ranks(raw), special_tokens={})
    rows = corpus_pipeline.encoding_stage(spark, docs, SMALL).collect()
    ids = Counter((i, tuple(theirs.encode_ordinary(t or "")), hashlib.sha256((t or "").encode()).hexdigest()) for i, t in texts if i != 6)
    assert Counter((r["doc_id"], tuple(r["ids"]), r["decoded_sha256"]) for r in rows if r["doc_id"] != 6) == ids
    assert len(rows) == len(texts)


def test_simhash_keeps_a_row_of_every_class_when_an_id_has_two_texts(spark):
    one, two = "alpha beta gamma delta epsilon zeta eta theta", "quite other words stand in the second of these texts"
    rows = [(5, one), (5, two), (6, one), (3, two + " "), (7, "a third text that is like no other one here")]
    kept = simhash.keep_one(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()
    assert Counter(tuple(r) for r in kept) == Counter([(5, one), (3, two + " "), (7, rows[4][1])])
    both = simhash.keep_one(spark.createDataFrame(rows[:2], "doc_id bigint, text string")).collect()
    assert Counter(tuple(r) for r in both) == Counter(rows[:2])


def test_running_sums_and_the_sweep_equal_plain_loops(spark):
    rng = np.random.default_rng(9)
    rows = []
    for k in range(40):
        base, more = [], []
        for kind in range(5):
            for out in (base, more):
                at = 0
                for _ in range(int(rng.integers(0, 12))):
                    start = at + int(rng.integers(0, 9))
                    at = start + int(rng.integers(1, 9))
                    if kind < 4 or out is more:
                        out.append((kind, start, at))
        rows.append((k, [int(x) for x in rng.integers(0, 100, int(rng.integers(0, 50)))], base, more))
    docs = spark.createDataFrame(rows, "k int, v array<bigint>, base array<struct<kind_no: int, start: int, end: int>>, more array<struct<kind_no: int, start: int, end: int>>")
    got = docs.select("k", F.expr(pii.running("v", 0, "{a} + {x}")).alias("sums"), pii.added("base", "more").alias("fresh")).collect()
    for r in got:
        _, v, base, more = rows[r["k"]]
        assert r["sums"] == [sum(v[:i]) for i in range(len(v))]
        free = [m for m in more if not any(b[0] == m[0] and b[1] < m[2] and m[1] < b[2] for b in base)]
        assert sorted((x["kind_no"], x["start"], x["end"]) for x in r["fresh"]) == sorted(free)


def test_wider_spans_against_the_truth(spark):
    """Planted wider data among look-alikes, many in one text; helper names as further columns do not matter."""
    true, rows = {}, []
    for k in range(60):
        kind, span = [("email", f"ann{k} (at) mail{k} (dot) com"), ("phone", f"(415) 555-{1000 + k}"), ("ip", f"2001:db8:85a3:8d3:1319:8a2e:370:{7000 + k}"), ("secret", f"password=abcdef{k:02d}0123456789")][k % 4]
        cue = {"email": "contact", "phone": "call", "ip": "server", "secret": "login"}[kind]
        text = f"Some words, {cue} {span} or else."
        true[k] = f"{kind}:{text.index(span)}:{text.index(span) + len(span)}"
        rows.append((k, text, "x", "y", "z"))
        rows.append((100 + k, f"Order no. 011-{100 + k}-{2000 + k}x and build a{k} at noon", "x", "y", "z"))
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, id string, spans string, _text string")
    found = {r["doc_id"]: r for r in pii.find(docs).select("doc_id", pii.listed(F.concat("spans", "secrets")).alias("all")).collect()}
    caught = sum(found[k]["all"] == true[k] for k in true)
    assert caught >= 0.9 * len(true) and sum(found[100 + k]["all"] == "" for k in range(60)) >= 57
    many = " ".join(f"user{k}@mail.org +1 (555) 010-{k:04d}" for k in range(10_000))
    one = pii.digests(spark.createDataFrame([(1, many)], "doc_id bigint, text string")).first()
    assert (one["n_email"], one["n_phone"]) == (10_000, 10_000) and one["spans"].startswith("email:0:14,phone:15:32,email:33:47")


def test_lines_are_labelled_apart_from_their_document(spark):
    """Junk lines put into good documents and good lines put into bad ones: the field marks the lines, not the document."""
    sf = "/root/testdata/sf0.01"
    docs, labels = common.table(spark, sf, "documents"), common.table(spark, sf, "labels")
    field = quality.train(docs, labels)
    assert abs(field.step[0, 1]) > 0.01 and abs(field.step[1, 0]) > 0.01
    rows = [(r["quality"], r["text"].encode().split(b"\n")) for r in docs.join(labels, "doc_id").where((F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0) & (F.size(F.split("text", "\n")) >= 8)).orderBy("doc_id").collect()]
    junk = [line for q, lines in rows if q == 0 for line in lines if line.count(b"!!") > 5 or line.count(b"|") > 5][:12]
    good = [lines for q, lines in rows if q == 1 and not any(line.count(b"!!") + line.count(b"|") > 2 for line in lines)]
    hits = []
    for k, lines in enumerate(good):
        mixed = [*lines[:3], *junk[3 * (k % 4) : 3 * (k % 4) + 3], *lines[3:]]
        p = field.lines([b"\n".join(mixed)])[0]
        hits += [x > 0.5 for x in p[3:6]] + [x < 0.5 for x in np.delete(p, [2, 3, 4, 5, 6])]
    assert len(good) > 10 and len(junk) == 12 and np.mean(hits) > 0.9


def test_main_region_is_the_best_of_all_runs():
    """The scan against every contiguous run, on random scores and on pages; whole pages come back whatever their class names."""
    rng = np.random.default_rng(2)
    for _ in range(300):
        scores = [float(x) for x in rng.integers(-4, 5, int(rng.integers(0, 14)))]
        runs = [(sum(scores[a:b]), -b) for a in range(len(scores)) for b in range(a + 1, len(scores) + 1)]
        total, end = max(runs, default=(0, 0))
        a, b = html_text.best_run(scores)
        assert (a, b) == (0, 0) if total <= 0 else (sum(scores[a:b]), -b) == (total, end)
    weights = html_text.default_weights()
    wrong = 0
    for page, main in html_text.default_pages():
        seen, scores, out = html_text.scored(page, weights)
        total = np.concatenate([[0], np.cumsum(scores)])
        best = max(((total[b] - total[a], -a, -b) for a in range(len(scores)) for b in range(a + 1, len(scores) + 1)), default=(0, 0, 0))
        a, b = html_text.best_run(scores)
        assert abs(total[b] - total[a] - best[0]) < 1e-9
        inside = " ".join(t.text for t, o in zip(seen[a:b], out[a:b], strict=True) if not o).split()
        assert html_text.main_text(page, weights).split() == inside
        wrong += inside != main.split()
    assert wrong < 0.15 * len(html_text.default_pages())


def test_class_names_are_no_veto(spark):
    words = "some words of the article " * 40
    whole = " ".join(words.split())
    for page in (
        f'<body class="page has-sidebar"><p>{words}</p></body>', f'<div class="post-header-layout related-12"><article><p>{words}</p></article></div>',
        f'<article data-id="share-1"><p>{words}</p></article>', f"<article class='post comments-open'><p>{words}</p></article>", f"<div class='comment'>{words}</div>", f"<div>{words}</div>", words, f"<table><tr><td>{words}",
    ):
        assert html_text.main_text(page) == whole, page[:60]
    assert html_text.main_text(f"<h2 class='section-header'>Head</h2><p>{words}") == f"Head\n{whole}"
    assert html_text.main_text("<article><p>one two<br>three</p></article>") == "one two three"
    reader = "".join(f'<div class="comment"><p>{words}</p></div>' for _ in range(4))
    assert html_text.main_text(f'<article><h1>Title</h1><p>Short article of a few words.</p></article><div class="comments">{reader}</div>') == "Title\nShort article of a few words."
    long = "word " * 200_000
    rows = [(1, "u", f"<article><p>{long}</p></article>", "x"), (2, None, None, "x"), (None, "v", "<p>a b c</p>", "x"), (2, None, None, "x")]
    got = html_text.texts(spark.createDataFrame(rows, "page_id bigint, url string, html string, text string")).collect()
    assert sorted((-1 if r["page_id"] is None else r["page_id"], r["n_chars"]) for r in got) == [(-1, 5), (1, 999_999), (2, 0), (2, 0)]


def test_links_within_one_hot_bucket(spark, monkeypatch):
    """All fingerprints share a segment; pairs of a large cell are compared in pieces."""
    monkeypatch.setattr(simhash, "TOGETHER", 3)
    rng = np.random.default_rng(8)
    high = rng.integers(0, 2**31, 300)
    high = np.unique(np.concatenate([high, high[:150] ^ 5, high[:100] ^ 0x10101, high[:60] ^ 0x1111]))
    label = list(range(len(high)))
    for a in range(len(high)):
        for b in np.nonzero(np.bitwise_count(high[:a] ^ high[a]) <= 3)[0]:
            if label[a] != label[b]:
                label = [label[b] if x == label[a] else x for x in label]
    marks = [int(x) << 32 | 77 for x in high]
    got = {r["fp"]: r["root"] for r in simhash.link_classes(spark.createDataFrame([(m,) for m in marks], "fp bigint")).collect()}
    mine = [got.get(m, m) for m in marks]
    assert len(set(zip(mine, label, strict=True))) == len(set(mine)) == len(set(label))


def naive_ln_p(m, ids, lengths, end):
    """One position after another: the softmax over what a window shows, classes normalised in full."""
    out, at = [], 0
    for n in lengths:
        text = [end, *ids[at : at + n]]
        for t in range(n):
            begin = max(0, (t // 16) * 16 - 16)
            row = m.row[text[t]]
            seen = range(begin, t + 1)
            w = np.array([float(m.ask[row] @ m.key[m.row[text[j]]]) + float(m.near[t - j]) for j in seen])
            w = np.exp(w - w.max())
            context = sum(x * m.value[m.row[text[j]]] for x, j in zip(w / w.sum(), seen, strict=True))
            z = context @ m.out + m.last[row]
            target = text[t + 1]
            out.append(float(z[m.kind[target]] - np.log(np.exp(z).sum()) + m.within[target]))
        at += n
    return np.array(out)


def test_scores_equal_a_plain_forward_pass():
    rng = np.random.default_rng(4)
    lengths = np.array([1, 16, 17, 50])
    ids = rng.integers(0, 40, lengths.sum())
    m = language_model.fit([rng.integers(0, 40, 300).tolist() for _ in range(4)], np.bincount(rng.integers(0, 40, 1200), minlength=60).astype(float), 59, steps=15)
    for w in m.weights():
        w += rng.normal(size=w.shape).astype(np.float32) * 0.3
    assert np.allclose(language_model.id_scores(m, ids, lengths, 59), naive_ln_p(m, ids, lengths, 59), atol=1e-3)
    # all classes and ids together have probability one
    assert abs(np.exp(m.within).sum() - len(np.unique(m.kind))) < 1e-2


def test_score_is_the_mixture_of_attention_and_word_share(spark, monkeypatch):
    """Frequent words are mixed in Python, rare ones where their count is joined: one formula for both, and for unknown words."""
    rows = [(k, t) for k, t in enumerate(["red fish blue fish", "one fish two fish red", "old new unseen words here", "", None, "fish " * 200] * 6)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    held = lambda i: zlib.crc32(str(i).encode()) % 7 == 2
    seen = Counter(w for i, t in rows if not held(i) for w in [*(t or "").encode().split(), b"\n"])
    n = sum(seen.values())
    made = []
    real = language_model.train
    monkeypatch.setattr(language_model, "train", lambda *a, **k: made.append(real(*a, **k)) or made[-1])
    monkeypatch.setattr(language_model, "FREQUENT", 30)
    got = {r["doc_id"]: r["score"] for r in language_model.score(docs, steps=3, rounds=1).collect()}
    own = language_model.subwords(bpe.default_vocabulary())
    for i, t in rows:
        words = [*(t or "").encode().split(), b"\n"]
        ids = [own.ids(w) for w in words]
        flat = [x for part in ids for x in part]
        p = language_model.id_scores(made[0], np.array(flat), np.array([len(flat)]), own.end)
        each = np.add.reduceat(p, np.cumsum([0, *map(len, ids)])[:-1])
        want = sum(math.log10(language_model.MIX * math.exp(a) + (1 - language_model.MIX) * seen[w] / n) for a, w in zip(each, words, strict=True))
        assert abs(got[i] - want) < 1e-3 * max(1, abs(want)), t
    nobody = language_model.score(docs.where("crc32(cast(cast(doc_id as string) as binary)) % 7 = 2"), steps=2, rounds=1).collect()
    assert nobody and all(r["train_tokens"] == 0 and r["base_score"] == 0 and r["n_known"] == 0 and r["score"] < 0 for r in nobody)


def test_what_the_fit_gathers_grows_with_the_corpus(spark):
    docs = common.table(spark, SMALL, "documents").select("text")
    vocabulary = bpe.default_vocabulary()
    row = np.zeros(language_model.subwords(vocabulary).size, np.int64)
    row[:500] = np.arange(500)
    row[500:] = 500
    count = lambda df, rate: df.transform(lambda x: language_model.gathered(x, row, rate, vocabulary)).agg(F.count("window").alias("w"), F.sum("n").alias("n")).first()
    one, two, all_ = count(docs, 0.25), count(docs.union(docs), 0.25), count(docs, 1.0)
    assert two["w"] == 2 * one["w"] and two["n"] == 2 * one["n"] and 0.2 < one["w"] / all_["w"] < 0.3


def test_any_pre_token_rule_gives_the_ids_of_tiktoken():
    import tiktoken

    raw, _ = bpe.default_vocabulary()
    for pattern in (r"[\p{L}\p{N}]+ ?|[^\p{L}\p{N}]", r"(?:\w+|\s+|[^\w\s]+)", r"[\s\S]{1,7}"):
        theirs = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=bpe.load_ranks(raw), special_tokens={})
        own = bpe.Tokenizer(raw, pattern)
        for t in ("a b c, d.", "one two  three\n four 12 é", "", " x", "word " * 50):
            assert own.encode(t) == theirs.encode_ordinary(t), (pattern, t)


def test_rules_beyond_one_shard(spark, monkeypatch):
    """Rules in shards judge as one index does; odd rows, repeats and clashing names beside them."""
    monkeypatch.setattr(url_filter, "SHARD", 3)
    rules = url_filter.default_rules() + [url_filter.host_rule("block", f"h{k}.example.org/p{k}/") for k in range(40)]
    urls = [None, "", "no url", "http://casino.org/poker", "http://a.example.net/en/x", *[f"https://h{k}.example.org/p{k}/x" for k in range(40)], "https://h3.example.org/p4/", "http://x.net/" + "long/" * 50_000]
    rows = [(None if k == 1 else k, u, "x", "y", 1) for k, u in enumerate(urls)] * 2
    pages = spark.createDataFrame(rows, "page_id int, url string, host string, token string, row_no int")
    got = Counter((r["url"], r["rule"], r["verdict"]) for r in url_filter.judge(pages, rules=rules).collect())
    monkeypatch.setattr(url_filter, "SHARD", 50_000)
    assert got == Counter((r["url"], r["rule"], r["verdict"]) for r in url_filter.judge(pages, rules=rules).collect())
    assert got["https://h7.example.org/p7/x", "h7.example.org/p7/", "block"] == 2 and got["https://h3.example.org/p4/", None, "allow"] == 2 and sum(got.values()) == len(rows)


def test_mixing_keeps_columns_of_any_name(spark):
    docs = spark.createDataFrame([(k, "s", "text", 1, 2.0, "o") for k in range(50)], "doc_id int, source string, text string, `own` int, rate double, `row` string")
    assert mixing.mix(docs).columns == [*docs.columns, "n_copies", "copy_no", "shuffle_key"]


def test_audio_digest_row(odd):
    """The contract's row from plain Python: the payload, its digest and tail, equal values for equal texts."""
    got = audio.digests(odd.select("doc_id", "text")).collect()
    want = Counter()
    for i, t in TEXTS:
        raw = (t or "").encode()
        payload = raw + b"\xff" * (max(1, -(-len(raw) // 576)) * 576 - len(raw))
        want[i, len(raw), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:])] += 1
    assert Counter((r["doc_id"], r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) for r in got) == want
    same = {}
    for r in got:
        same.setdefault(r["payload_sha256"], set()).add((r["n_bytes"], r["media_bytes"], r["media_sha256"], r["feature"]))
    assert all(len({x[1:] for x in v}) == 1 for v in same.values()) and all(r["media_bytes"] >= r["payload_bytes"] for r in got)


def test_pipeline_on_an_empty_table_and_on_clashing_names(spark, odd, empty):
    """Stages on no rows give none; columns with the names of helpers go through all but the last stage."""
    import corpus_pipeline

    clash = odd.where("doc_id < 5").withColumnsRenamed({"row": "mark", "fp": "raw_hash", "key": "id", "copy_no": "score"})
    for docs, some in ((empty, False), (clash, True)):
        names = docs.columns
        for _, stage in corpus_pipeline.STAGES[:-1]:
            docs = common.materialise(stage(spark, docs, SMALL))
            assert docs.columns == names
        assert some or docs.count() == 0
        assert corpus_pipeline.STAGES[-1][1](spark, docs, SMALL).count() == docs.count()


def test_near_stage_takes_candidates_from_fingerprints(spark, monkeypatch):
    """Without any band in common the fingerprints' classes alone bring copies together; their links are verified."""
    import corpus_pipeline

    long = [f"w{x}" for x in range(400)]
    texts = [" ".join(long), " ".join([*long[:200], "other", *long[201:]]), "so it goes " * 400 + "one two three four five six", "so it goes " * 400 + "six five four three two one"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    of = {r["doc_id"]: r["component_id"] for r in simhash.near_duplicates(docs).collect()}
    assert of == {0: 0, 1: 0, 2: 2, 3: 2}
    bands = near_copies.marked
    monkeypatch.setattr(near_copies, "marked", lambda rows, words: bands(rows, words).withColumn("keys", F.array("mark")))
    assert [r["doc_id"] for r in near_copies.keep_one(docs).orderBy("doc_id").collect()] == [0, 1, 2, 3]
    assert [r["doc_id"] for r in corpus_pipeline.near_stage(spark, docs, SMALL).orderBy("doc_id").collect()] == [0, 2, 3]


def test_texts_that_nobody_is_like_make_no_pairs(spark, monkeypatch):
    """Edits of one text at all distances: every link is found, and pairs do not grow with the square of the group."""
    rng = np.random.default_rng(5)
    base = [f"w{x}" for x in rng.permutation(150)]
    rows = []
    for n in range(240):
        other = list(base)
        for at in rng.choice(150, n % 8, replace=False):
            other[at] = f"new{n}x{at}"
        rows.append((n, " ".join(other)))
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    sets = [set(near_copies.shingles(t.encode()).tolist()) for _, t in rows]
    label = list(range(len(rows)))
    links = {(a, b) for a in range(240) for b in range(a) if len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b])}
    for a, b in links:
        label = [label[b] if x == label[a] else x for x in label]
    want = {min(n for n in range(240) if label[n] == k) for k in set(label)}
    met = []
    pairs = near_copies.index_pairs
    monkeypatch.setattr(near_copies, "index_pairs", lambda *a: met.append(pairs(*a).cache()) or met[0])
    assert {r["doc_id"] for r in near_copies.keep_one(docs).collect()} == want and len(want) > 80
    assert met[0].count() < 2 * 240
    # alone, with no class known, the index loses no link, also when a shingle's rows are dealt over tasks
    monkeypatch.setattr(near_copies, "TOGETHER", 50)
    held = spark.createDataFrame([(n, [x - (1 << 64) if x >> 63 else x for x in s]) for n, s in enumerate(sets)], "mark bigint, held array<bigint>")
    found = {(max(r["x"], r["y"]), min(r["x"], r["y"])) for r in pairs(held, held.select("mark", F.col("mark").alias("root")), 0.8).collect()}
    assert links <= found


def test_short_pre_tokens_are_merged_by_a_plain_list():
    """Both ways of merging give tiktoken's ids; the tree is for long pre-tokens only."""
    import tiktoken

    raw, pattern = bpe.default_vocabulary()
    ranks = bpe.load_ranks(raw)
    theirs = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
    rng = np.random.default_rng(1)
    longest = max(map(len, ranks))
    for n in [1, 2, 3, bpe.SHORT - 1, bpe.SHORT, *rng.integers(1, bpe.SHORT, 300).tolist()]:
        piece = "".join(rng.choice(list("thenoraiéß"), n))
        want = theirs.encode_ordinary(piece)
        assert bpe.merge_short(piece.encode(), ranks) == bpe.merge(piece.encode(), ranks, longest) == want


def test_the_fit_takes_every_window_of_every_training_text(spark, monkeypatch):
    """As many windows as there are, each once over all rounds; one row of weights comes to the driver."""
    docs = common.table(spark, SMALL, "documents").select("text")
    vocabulary = bpe.default_vocabulary()
    row = np.zeros(language_model.subwords(vocabulary).size, np.int64)
    there = language_model.gathered(docs, row, 1.0, vocabulary).agg(F.count("window")).first()[0]
    seen = []
    mean = language_model.averaged
    monkeypatch.setattr(language_model, "averaged", lambda made: seen.append(common.materialise(made)) or mean(seen[-1]))
    language_model.train(docs, common.materialise(language_model.word_counts(docs)), vocabulary, rounds=3, steps=1)
    assert len(seen) == 3 and sum(r["n"] for made in seen for r in made.select("n").collect()) == there
    rows = [(1, np.array([1.0, 3.0], np.float32).tobytes()), (3, np.array([5.0, 7.0], np.float32).tobytes())]
    assert mean(spark.createDataFrame(rows, "n bigint, weights binary").repartition(2)).tolist() == [4.0, 6.0]
    assert mean(spark.createDataFrame([], "n bigint, weights binary")) is None


def test_words_and_ids_of_many_texts_at_once():
    """Words are encoded together; what no lone blank parts, and every word under another rule, goes one by one."""
    texts = [b"  The cat's 12ab\x0b!! ", b"", b" \t\r\n", "a\u00a0b \u3000 \u2003x \u0085z d\x1ce \u00dcn\u00ef".encode(), b"\xff\xc3 q\x85 \xa0", "the CAT the end".encode() * 3]
    raw, pattern = bpe.default_vocabulary()
    for rule in (pattern, r"(?:\w+|\s+|[^\w\s]+)"):
        own = language_model.subwords((raw, rule))
        names, code, per_text, ids, mine, lengths = language_model._tokens(pa.array([b"left out", *texts], pa.binary()).slice(1), own)
        want = [[*t.lower().split(), b"\n"] for t in texts]
        assert [names[c] for c in code] == [w for words in want for w in words] and per_text.tolist() == list(map(len, want))
        assert [own.ids(w) for words in want for w in words] == [part.tolist() for part in np.split(ids, np.cumsum(mine)[:-1])]
        assert lengths.tolist() == [sum(len(own.ids(w)) for w in words) for words in want]
        assert own.of_all([])[0].tolist() == [] and own.of_all([b"\n"])[0].tolist() == [own.end]


def test_a_step_follows_the_slope_of_the_loss():
    """The gradients of a step equal differences of the loss by a plain forward pass, for weights of every kind."""
    rng = np.random.default_rng(8)
    row = np.minimum(np.arange(60), 30)
    ids, lengths = rng.integers(0, 60, 90), np.array([1, 16, 33, 40])
    m = language_model.start(np.bincount(ids, minlength=60).astype(float), row, language_model.followers(row, ids, lengths, 59, 31).reshape(31, 31))
    inputs, targets, valid, first, _ = language_model.windows(ids, lengths, 59)

    def loss():
        return -(language_model.target_scores(m, inputs, targets, first) - m.within[targets])[valid].mean(dtype=np.float64)

    fit = language_model.Fit(m, 0.0)
    fit.flat += rng.normal(size=len(fit.flat)).astype(np.float32) * 0.3
    fit.on(row[inputs], m.kind[targets], valid, first)
    got = fit.m1 / 0.1
    at = 0
    for w in m.weights():
        for k in np.argsort(-np.abs(got[at : at + w.size]))[[0, 1, 5]]:
            i = np.unravel_index(k, w.shape)
            old, slopes = w[i], []
            for h in (0.02, -0.02):
                w[i] = old + h
                slopes.append(loss())
            w[i] = old
            assert abs((slopes[0] - slopes[1]) / 0.04 - got[at + k]) < 1e-3 + 0.02 * abs(got[at + k])
        at += w.size


def test_rounds_read_the_rows_of_every_training_text_once(spark, monkeypatch):
    """The rounds read rows that were kept when followers were counted, of each text and id once; the kept table goes."""
    docs = common.table(spark, SMALL, "documents").select("text")
    vocabulary = bpe.default_vocabulary()
    counts = common.materialise(language_model.word_counts(docs))
    made, gone = [], []
    keep = language_model.materialise

    def stored(df):
        made.append(keep(df))
        got = made[-1].where("rows is not null").select("turn", "rows", "lengths").collect()
        lengths = [np.frombuffer(r["lengths"], np.int64) for r in got]
        assert {r["turn"] for r in got} == {0, 1, 2} and all(len(r["rows"]) == 2 * n.sum() for r, n in zip(got, lengths, strict=True))
        assert sum(map(len, lengths)) == docs.count() and sum(n.sum() for n in lengths) == language_model.subword_counts(counts, vocabulary).sum()
        return made[-1]

    monkeypatch.setattr(language_model, "materialise", stored)
    monkeypatch.setattr(language_model, "forget", gone.append)
    language_model.train(docs, counts, vocabulary, rounds=3, steps=1)
    assert len(made) == 1 and gone == made
