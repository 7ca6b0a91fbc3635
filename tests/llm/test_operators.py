"""Text operators against brute force on small tables, and on awkward rows."""

import hashlib
import math
import random
import re
import zlib

import compare
import pytest
from pyspark.sql import functions as F

from chronolink.llm import decontaminate, language, mixing, mjpeg, ngram_join, pii, registry, secrets, suffix_dedup, toxicity, wrappers

LONG = "lorem ipsum dolor sit amet " * 4000
ROWS = [(1, None, None, None), (2, "", "a", "en"), (3, "x", "a", "en"), (4, LONG, None, "fr"), (4, LONG, None, "fr"), (5, LONG, "b", "en"), (6, " \t\n", "b", None), (None, "some words here and there again", "a", "en"), (7, "héllo wörld " * 30, "c", "de")]


@pytest.fixture(scope="module")
def awkward(spark):
    df = spark.createDataFrame(ROWS, "doc_id long, text string, source string, lang string")
    return df.withColumns({c: F.lit("clash") for c in ("size", "n", "score", "key", "block", "url", "kind")})


@pytest.mark.parametrize("name", sorted(registry.ORACLES))
def test_against_sql(spark, sf, name):
    assert compare.spark_rows(registry.QUERIES[name](spark, sf)) == compare.sql_rows(registry.ORACLES[name], sf)


@pytest.fixture(scope="module")
def texts(spark, sf):
    return {r.doc_id: r.text or "" for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()}


def brute_repeats(texts, length=100):
    seen, out = set(), {}
    for i in sorted(texts):
        b = texts[i].encode()
        gone = bytearray(len(b))
        for k in range(len(b) - length + 1):
            w = b[k : k + length]
            if w in seen:
                gone[k : k + length] = b"\1" * length
            else:
                seen.add(w)
        kept = bytes(x for x, g in zip(b, gone) if not g)
        out[i] = (len(b), sum(gone), sum(gone[k] and not (k and gone[k - 1]) for k in range(len(b))), hashlib.sha256(kept).hexdigest())
    return out


@pytest.mark.parametrize(("batches", "size"), [(1, 1 << 21), (5, 1 << 21), (2, 3000)])
def test_repeats(spark, sf, texts, batches, size):
    """With small slices a task meets the same gram in many of them."""
    got = suffix_dedup.remove_repeats(spark.read.parquet(f"{sf}/documents.parquet"), batches=batches, slice_bytes=size)
    assert {r[0]: tuple(r[1:5]) for r in got.collect()} == brute_repeats(texts)


def brute_groups(texts):
    sets = {}
    for i, t in texts.items():
        x = t.encode().lower().split()
        sets[i] = frozenset(tuple(x[k : k + 5]) for k in range(max(1, len(x) - 4))) if x else frozenset()
    parent = {i: i for i in sets}

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]) and root(a) != root(b):
                x, y = root(a), root(b)
                parent[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), root(i)) for i in sets}


def test_jaccard(spark, sf, texts):
    got = ngram_join.jaccard_groups(spark.read.parquet(f"{sf}/documents.parquet"))
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got.collect()} == brute_groups(texts)


def test_jaccard_small_sets(spark):
    words = "a b c d e f g h i j k l m n o p q r s t".split()
    texts = {i: " ".join(words[: 4 + i % 17]) + (" z" if i % 3 == 0 else "") for i in range(60)}
    df = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in ngram_join.jaccard_groups(df).collect()} == brute_groups(texts)


def test_jaccard_across_prefix_sizes(spark):
    """Lone pairs of 7 and 8, 6 and 8, 7 and 9 shingles: the smaller set has the short prefix, the larger one the long."""
    texts = {}
    for k, (a, b) in enumerate([(7, 8), (6, 8), (7, 9)] * 4):
        words = [f"w{k}x{i}" for i in range(b + 4)]
        texts |= {2 * k: " ".join(words), 2 * k + 1: " ".join(words[: a + 4])}
    rng = random.Random(4)
    for k in range(20, 220):  # and pairs of any size, an edit apart
        words = [f"w{k}x{i}" for i in range(rng.randint(5, 20))]
        other = list(words)
        for _ in range(rng.randint(0, 2)):
            place = rng.choice([0, -1, rng.randrange(len(other))])
            other[place] = f"y{k}"
        texts |= {2 * k: " ".join(words), 2 * k + 1: " ".join(other[rng.randint(0, 1) : len(other) - rng.randint(0, 2)])}
    df = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    rows = ngram_join.jaccard_groups(df).collect()
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in rows} == brute_groups(texts)
    by = {r.doc_id: r for r in rows}
    assert all(by[i].component_id == i - i % 2 for i in range(24))
    assert all(r.n_links == (by[r.doc_id ^ 1].component_id == r.component_id) for r in rows)


def test_media_round_trip(spark, sf, texts):
    out = mjpeg.as_media(spark.read.parquet(f"{sf}/documents.parquet")).collect()
    for r in out:
        b = texts[r.doc_id].encode()
        p = b + b"\xff" * (-len(b) % 576 if b else 576)
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(b), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-32:]))
        assert mjpeg.decode_frames(mjpeg.frames_of(r.media)).tobytes() == p


def test_shots(spark):
    df = spark.createDataFrame([(1, "a" * 5760 + "Z" * 5760)], "doc_id long, text string")
    rows = mjpeg.clips(mjpeg.as_media(df)).orderBy("clip").collect()
    assert [(r.first_frame, r.n_frames) for r in rows] == [(0, 10), (10, 10)] and rows[1].start_s == 0.4


def test_learners(spark):
    sf = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    s = toxicity.score(docs, toxicity.learn(docs, labels)).join(labels, "doc_id").where(toxicity.held_out(F.col("doc_id")))
    tp, fp, fn = s.agg(F.sum(F.expr("int(predicted=1 and toxic=1)")), F.sum(F.expr("int(predicted=1 and toxic=0)")), F.sum(F.expr("int(predicted=0 and toxic=1)"))).first()
    assert tp >= 3 * fp and tp >= fn
    lang = language.op4_language_ecoc(spark, sf).where("held_out").join(docs.select("doc_id", "lang"), "doc_id")
    assert lang.where("lang = lang_pred").count() >= 0.97 * lang.count()


def test_interactions_are_learnt():
    """Two terms that are harmless alone: only the pair is toxic, which no sum of weights can say."""
    import numpy as np

    rng = np.random.default_rng(0)
    x = rng.random((1200, 2)) < 0.5
    y = (x[:, 0] & x[:, 1]).astype(float)
    owner, index = np.nonzero(x)
    slot = np.full(1 << toxicity.BITS, -1)
    m = toxicity._fit(toxicity.Machine(slot, -1.0, np.zeros(0), np.zeros((0, 4))), owner, index, y, 2, 4, 60, 1)
    pair = (m.vector[0] * m.vector[1]).sum()
    assert m.bias + m.weight[0] < 0 and m.bias + m.weight[1] < 0 < m.bias + m.weight.sum() + pair


def test_pairs_are_learnt_from_texts(spark):
    """Either of two words alone is toxic half the time, and so is any other; together, or neither, they tell."""
    rng = random.Random(2)
    filler = [f"word{chr(97 + k % 26)}{chr(97 + k // 26)}" for k in range(60)]
    rows = []
    for i in range(2400):
        a, b = rng.random() < 0.5, rng.random() < 0.5
        x = rng.sample(filler, 8) + ["zig"] * a + ["qov"] * b
        rng.shuffle(x)
        rows.append((i, " ".join(x), int(a == b)))
    df = spark.createDataFrame(rows, "doc_id long, text string, toxic int")
    got = toxicity.score(df, toxicity.learn(df.drop("toxic"), df.drop("text"))).join(df, "doc_id").where(toxicity.held_out(F.col("doc_id"))).collect()
    assert sum((r.score >= 0.5) == r.toxic for r in got) >= 0.95 * len(got)


def test_score_by_brute_force(spark):
    """The machine's formula summed over all pairs of inputs."""
    import numpy as np
    import pyarrow as pa

    rng = np.random.default_rng(1)
    texts = pa.array(["alpha beta gamma", "beta delta", "", "alpha alpha delta epsilon"])
    row, bucket = toxicity.terms(texts)
    known = np.unique(bucket)
    slot = np.full(1 << toxicity.BITS, -1)
    slot[known] = np.arange(len(known))
    m = toxicity.Machine(slot, -0.3, rng.normal(size=len(known)), rng.normal(size=(len(known), 3)))
    for i, s in enumerate(m.scores(texts)):
        x = slot[bucket[row == i]]
        f = m.bias + m.weight[x].sum() + sum(m.vector[a] @ m.vector[b] for k, a in enumerate(x) for b in x[k + 1 :])
        assert abs(s - 1 / (1 + math.exp(-f))) < 1e-9


def test_codewords():
    for n in (1, 2, 4, 9, 40):
        c = language.codewords(n)
        assert c.shape[0] == n and len({tuple(r) for r in c}) == n


def test_secrets(spark, sf, texts):
    rows = secrets.op5_secret_grammar(spark, sf).collect()
    for r in rows:
        t = texts[r.doc_id]
        o = [(m.start(), 0, f"assign:{m.start()}:{m.end()}") for m in re.finditer(r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", t, re.ASCII) if len(m[1]) >= 12]
        o += [(m.start(), 1, f"access:{m.start()}:{m.end()}") for m in re.finditer("AKIA[A-Z0-9]+", t) if len(m[0]) >= 18]
        o += [(m.start(), 2, f"hex:{m.start()}:{m.end()}") for m in re.finditer("[0-9a-f]+", t) if len(m[0]) >= 16]
        assert r.base_sha256 == hashlib.sha256(",".join(x[2] for x in sorted(o)).encode()).hexdigest()


def test_automaton_folds_and_scores():
    rng = __import__("random").Random(1)
    words = ["".join(rng.choice("dh") for _ in range(20)) for _ in range(200)]
    a = secrets.Automaton(words)
    assert a.size < 60 and a.log_likelihood(words[0]) > -40 and a.log_likelihood("lll") == float("-inf")


def test_pii():
    t = "mail a.b@c.de, x@y and 1.2.3.4 or 1.2.3.999, 4111 1111 1111 1111 and 4111 1111 1111 1112, +1 (017) 555-7713 +12."
    got = {(k, t[a:b]) for k, a, b in pii.base_spans(t)}
    assert got == {("email", "a.b@c.de"), ("ip", "1.2.3.4"), ("card", "4111 1111 1111 1111"), ("phone", "+1 (017) 555-7713")}


def test_pii_query(spark, sf, texts):
    """Base spans of the query against the patterns of the contract as plain regular expressions."""

    def sums(d):
        odd = sum(int(c) for c in d[-1::-2])
        return (odd + sum(sum(map(int, str(2 * int(c)))) for c in d[-2::-2])) % 10 == 0

    for r in pii.op9_pii_boosting(spark, sf).collect():
        t = texts[r.doc_id]
        email = [m.span() for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)]
        ip = [m.span() for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t) if all(int(x) <= 255 for x in m[0].split("."))]
        card = [m.span() for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t) if 13 <= len(d := re.sub("[^0-9]", "", m[0])) <= 19 and sums(d)]
        phone = [m.span() for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t) if 9 <= len(re.sub("[^0-9]", "", m[0])) <= 15]
        assert (r.n_email, r.n_ip, r.n_card, r.n_phone) == tuple(map(len, (email, ip, card, phone)))
        want = ",".join(f"{k}:{a}:{b}" for k, found in (("email", email), ("ip", ip), ("card", card), ("phone", phone)) for a, b in found)
        assert r.base_sha256 == hashlib.sha256(want.encode()).hexdigest() and set(want.split(",")) - {""} <= set(r.spans.split(","))


def test_reformatted_pii_is_added(spark):
    """Personal data written in ways that the base patterns miss, planted among numbers that are none."""
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet")
    selector = pii.learn(docs)
    assert selector.precision >= 0.95 and selector.recall >= 0.9 and selector.n_aside > 500
    good = ["reach jane.roe (at) mail (dot) example (dot) org", "host 192[.]168[.]44[.]7 is down", "phone (415) 555-2671 works", "card 4111.1111.1111.1111 was used", "iban DE89 3704 0044 0532 0130 00 please", "ssn 536-90-4399 given", "tel 415-555-2671 again", "pay 5500/0000/0000/0004 now", "mail bob @ example.com today", "node 2001:db8:85a3:8d3:1319:8a2e:370:7348 up"]
    bad = ["on 2020-10-12 11:30:05 it rained", "isbn 978-3-16-148410-0 is sold", "order 12345678 came", "from 1999 - 2004 they", "total 1 200 300 paid", "card 4111.1111.1111.1112 fails", "years 1990-1991 and", "version 3.14.159 of", "at 10:20:30:40 it", "at 48.8566 22.3522 there", "number 123456789 is"]
    spans = selector.select([f"the old {x} and so on" for x in good + bad], [[]] * (len(good) + len(bad)))
    hits = [bool(found) for found, _ in spans]
    assert sum(hits[: len(good)]) >= 0.9 * len(good) and sum(hits[len(good) :]) <= 0.1 * len(bad)
    table = spark.createDataFrame([(i, f"the old {x} and so on") for i, x in enumerate(good)], "doc_id long, text string")
    assert pii.find(table, selector).where("n_added > 0").count() >= 0.9 * len(good)
    assert pii.find(table, pii.Selector(None, 1.0)).where("n_added > 0").count() == 0  # without the trees
    assert pii.redact(table, selector).where("text like '%(415)%'").count() == 0


def test_formats_are_learnt(spark):
    """Credentials of formats that stand assigned in some texts are found where nothing assigns them."""
    rng = random.Random(8)
    letters = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789"
    form = lambda: rng.choice([f"acme_{''.join(rng.choices(letters, k=28))}", f"{''.join(rng.choices('ABCDEFGHJKLMNPQRSTUVWXYZ23456789', k=32))}"])
    words = "the quick brown fox jumps over lazy dogs while internationalization committees deliberate about configuration_files".split()
    plain = lambda: " ".join(rng.choices(words, k=30))
    rows = [(i, f"{plain()} api_key = {form()} {plain()}") for i in range(300)]
    wanted = {i: form() for i in range(300, 360)}
    rows += [(i, f"{plain()} {x} {plain()}") for i, x in wanted.items()]
    other = ["site-map-2020-10-11", "usr/share/zoneinfo/Europe", "a1b2c3d4e5f6g7", "release_notes_v2.10.3", "https/example.com/page10"]
    rows += [(360 + i, f"{plain()} {x} {plain()}") for i, x in enumerate(other * 8)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: r for r in secrets.find(df, secrets.infer(df, formats=False)).collect()}
    texts = dict(rows)
    right = sum(f"grammar:{texts[i].index(x)}:{texts[i].index(x) + len(x)}" in got[i].spans for i, x in wanted.items())
    assert right >= 0.9 * len(wanted) and sum(r.n_grammar for r in got.values()) <= right / 0.9
    assert sum(got[i].n_fit for i in range(300)) >= 270
    known = secrets.find(spark.createDataFrame([(1, f"push with {secrets.made('github', 500)[400]} and {secrets.made('stripe', 500)[400]}.")], "doc_id long, text string"), secrets.infer(df)).first()
    assert known.n_grammar == 2


def test_all_secrets_are_learnt(spark):
    """Automata, chain and thresholds count every document and every value, not some of them."""
    rng = random.Random(9)
    draw = lambda k: "".join(rng.choices("ABCDEFGHJKLMNPQRSTUVWXYZ23456789", k=k))
    rows = [(i, f"note {i} api_key = zeta_{draw(20)} for report-{i:06d}-v") for i in range(2_600)]
    grammar = secrets.infer(spark.createDataFrame(rows, "doc_id long, text string").repartition(7), formats=False)
    family = grammar.families["assign", "alnum"]
    assert family.automaton.visits[0] + sum(family.aside.values()) == 2_600 and grammar.n_ordinary == 2_600
    assert family.start == {"z": {"e": {"t": {"a": {"_": {}}}}}} and len(family.symbols("zeta_AB")) == 7
    assert grammar.fits(f"zeta_{draw(20)}") and not grammar.fits("report-000001-v")


def test_templates(spark):
    docs = spark.createDataFrame([(1, "So. A train travels 95 km from Rome to Milan in 2 hours and returns, how fast is it going on 95 km?"), (2, "A train travels 95 km from Rome to Milan in 2 hours and returns, how fast is it going on 17 km?"), (3, "nothing of that kind is in here at all, really")], "doc_id long, text string")
    items = spark.createDataFrame([(7, "A train travels 80 km from Berlin to Bonn in 4 hours and returns, how fast is it going on 80 km?"), (8, "short one")], "item_id long, text string")
    assert [(r.doc_id, r.item_id) for r in decontaminate.leaks(docs, items).collect()] == [(1, 7)]


def test_two_variants_in_one_document(spark):
    """Each variant corresponds by itself; windows of the one and of the other do not."""
    ask = "At the weekly market {} has {} apples and then buys {} more of them from the old farmer, how many are there in the end?"
    docs = spark.createDataFrame([(1, ask.format("Anna", 7, 4) + " " + "filler words in between " * 5 + ask.format("Tom", 5, 9)), (2, ask.format("Anna", 7, 7))], "doc_id long, text string")
    items = spark.createDataFrame([(7, ask.format("Tom", 5, 3))], "item_id long, text string")
    assert [(r.doc_id, r.item_id, r.share) for r in decontaminate.leaks(docs, items).collect()] == [(1, 7, 1.0)]


def test_short_items(spark):
    """Under eight words there is one window: a name in front reads both ways, and under four words the words themselves count."""
    texts = {1: "please answer What is the capital of France today", 2: "he said blue whale again", 3: "a blue, green whale", 4: "前置き東京の首都は何ですか続き", 5: "1 2 3 4 5 6 7 8 9 10", 6: "9 8 7 6 5 4 3 2 1 0"}
    items = {10: "What is the capital of France", 11: "Blue whale", 12: "東京の首都は何ですか", 13: "1 2 3 4 5 6 7 8 9", 14: "", 15: "...", 16: "首都"}
    docs, bench = spark.createDataFrame(list(texts.items()), "doc_id long, text string"), spark.createDataFrame(list(items.items()), "item_id long, text string")
    twice = docs.union(docs)  # repeated rows count once
    assert sorted((r.doc_id, r.item_id) for r in decontaminate.leaks(twice, bench.union(bench)).collect()) == [(1, 10), (2, 11), (4, 12), (4, 16), (5, 13)]


def test_leaks_are_found(spark, sf, texts):
    items = {r.item_id: r.text for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()}
    want = {(d, i) for i, x in items.items() for d, t in texts.items() if x in t or x.upper() in t}
    assert {(r.doc_id, r.item_id) for r in decontaminate.op7_template_decontamination(spark, sf).collect()} == want


def test_mix(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = mixing.mix(docs).join(docs.select("doc_id", "source"), "doc_id").toPandas()
    by = rows.groupby("source").agg(size=("size", "sum"), target=("target", "max"), taken=("taken", "sum"), most=("size", "max"))
    weights = dict(zip(sorted(by.index), [3, 1, 2] * 20))
    aims, free = {}, set(by.index)
    while True:
        level = (1.5 * by["size"].sum() - sum(aims.values())) / sum(weights[k] for k in free)
        over = [k for k in free if level * weights[k] > 2 * by["size"][k]]
        if not over:
            break
        for k in over:
            aims[k] = 2 * by["size"][k]
            free.discard(k)
    aims |= {k: level * weights[k] for k in free}
    assert all(abs(aims[k] - by.target[k]) < 1e-6 * aims[k] + 1e-9 for k in aims)
    assert ((by.taken - by.target).abs() <= by.most).all() and (rows.taken <= 2 * rows["size"]).all()


def test_duals_reach_far_roots(spark):
    """A few very long documents among many short ones need duals far from zero."""
    rows = [("a", 20_000, 50), ("a", 150, 6_000), ("b", 1_000_000, 1), ("b", 200, 5_000), ("c", 20_000, 50), ("c", 150, 6_000)]
    aims = [("a", 1_900_000, 380_000.0), ("b", 2_000_000, 800_000.0), ("c", 1_900_000, 3_420_000.0)]
    histogram = spark.createDataFrame(rows, "source string, size long, n long").coalesce(1)
    found = mixing.duals(histogram, spark.createDataFrame(aims, "source string, source_size long, target double"), mixing.Scratch(spark, "test"))
    duals = {r.source: r for r in found.collect()}
    for source, _, target in aims:
        d = duals[source]
        got = sum(n * size * 2 / (1 + math.exp(min(700, -d.dual * size / d["mean"]))) for s, size, n in rows if s == source)
        assert abs(got - target) < 1e-6 * target


def test_pages(spark, sf):
    pages = {r.page_id: r.html for r in spark.read.parquet(f"{sf}/pages.parquet").collect()}
    for r in wrappers.op10_html_wrappers(spark, sf).collect():
        h = pages[r.page_id]
        body = h[h.index("<article>") + 9 :].split("</article>")[0]
        blocks = [" ".join(__import__("html").unescape(re.sub("<[^>]*>", "", x.replace("<br>", " "))).split()) for x in re.split("</?(?:p|h1)>", body)]
        assert r.text == "\n".join(x for x in blocks if x) and r.n_chars == len(r.text)


def test_page_parts():
    page = '<body><div class="cookie-notice">We use</div><main><h1>T &lt;x&gt;</h1><p>One<br>two <b>three</b></p><ul><li>a<li>b</ul><div id="comments"><p>nice</p></div><form>q</form></main></body>'
    assert wrappers.extract(page) == "T <x>\nOne two three\na\nb"
    assert wrappers.extract(None) == wrappers.extract("") == ""


def test_region_keeps_all_main_text():
    def words(k, n):
        return " ".join(f"w{k}x{i}" for i in range(n))

    parted = [f'<body><div class="content"><div class="body"><p>{words(k, 65)}</p></div><div class="more"><p>{words(-k, 35)}</p></div></div></body>' for k in range(1, 5)]
    label = wrappers.region(wrappers.infer(parted))
    assert label == "div.content" and wrappers.extract(parted[0], label) == f"{words(1, 65)}\n{words(-1, 35)}"
    two = [f'<body><article class="a"><p>{words(k, 62)}</p></article><article class="b"><p>{words(-k, 38)}</p></article></body>' for k in range(1, 5)]
    assert wrappers.extract(two[0], wrappers.region(wrappers.infer(two))) == f"{words(1, 62)}\n{words(-1, 38)}"
    links = "".join(f'<p><a href="/{i}">link {i}</a></p>' for i in range(5))
    alone = f'<body><div class="links">{links}</div><article><p>{words(1, 9)}</p></article></body>'
    assert wrappers.extract(alone, wrappers.region(wrappers.infer([alone]))) == words(1, 9)


def test_wrapper_is_of_all_pages(spark):
    """What only few of a host's pages have is optional, whatever part they are in; common texts are common to all of them."""
    page = lambda k: f'<body><div class="n">Always here</div><div class="n2">{"Mostly here" if k != 77 else "Not this time"}</div><div class="t"><p>text {k} of page {k}</p>{"<table><td>once only</td></table>" if k == 42 else ""}</div></body>'
    table = spark.createDataFrame([(k, f"http://one.example/{k}", page(k)) for k in range(100)] * 2, "page_id long, url string, html string")
    for part in (128, 8, 3):
        row = wrappers.regions(table, wrappers.Scratch(spark, "test"), part).first()
        assert row.constants == ["Always here"] and "once only" in row.wrapper and row.wrapper.count("Always here") == 1


def test_wrapper_decides(spark):
    """Pages of plain divs: without the words of class names, and with nothing but the host's other pages to go by."""

    def article(k):
        return [f"Heading {k} of its own", *(f"Paragraph {k}.{i} says {'this and that ' * (i + k % 3 + 1)}{k}" for i in range(3 + k % 3))]

    def page(k, extra=""):
        menu = "".join(f'<a href="/{i}">Section {i}</a> ' for i in range(5)) + f'<a href="/p{k - 1}">Previous {k - 1}</a>'
        text = "".join(f"<p>{x}</p>" for x in article(k))
        return f'<html><body><div class="q1">Site slogan constant</div><div class="q2">{menu}</div><div class="q3"><div class="q4"><p>Read more about us</p>{text}<p>All <i>rights</i> kept</p></div></div>{extra}<div class="q5">Copyright 2024</div></body></html>'

    rows = [(k, f"http://one.example/{k}", page(k)) for k in range(6)]
    rows += [(10 + k, f"http://copies.example/{k}", page(1, f"<div><span>{k}</span></div>")) for k in range(6)]  # one text six times
    rows += [(20, "http://lone.example/", page(2)), (21, None, page(3)), (22, "http://one.example/x", None), (22, "http://one.example/x", ""), (0, "http://one.example/0", page(0)), (None, "http://one.example/9", page(9))]
    table = spark.createDataFrame([(*r, "clash", "clash") for r in rows], "page_id long, url string, html string, region string, text string")
    got = wrappers.main_text(table).collect()
    assert len(got) == len(rows)
    for r in got:
        if r.url and r.url.startswith("http://one") and r.page_id != 22:
            assert r.text == "\n".join(article(r.page_id if r.page_id is not None else 9)) and r.n_chars == len(r.text)
        elif r.url and r.url.startswith("http://copies"):
            assert "\n".join(article(1)) in r.text
        elif r.page_id == 22:
            assert r.text == "" and r.n_chars == 0
        else:  # nothing to compare with but the page's own repeats, and without a host not even these
            assert "Read more about us" in r.text and ("Site slogan constant" in r.text) == (r.url is None)
    pages = [h for _, u, h in rows[:6]]
    wrapper = wrappers.infer(pages)
    assert wrappers.region(wrapper, words=False) in ("div.q3", "div.q4")
    assert {"Site slogan constant", "Read more about us", "Copyright 2024", "All rights kept"} <= set(wrappers.template(wrapper))
    assert wrappers.extract(pages[0], words=False) != wrappers.extract(pages[0], wrappers.region(wrapper, False), frozenset(wrappers.template(wrapper)), False) == "\n".join(article(0))


def test_long_stretches_are_aligned():
    """Without anchors, and beyond the size up to which the longest blocks are looked for, still only what one side lacks is optional."""
    draw = random.Random(4)
    page = [("tag", f"x{i}") for i in draw.choices(range(6), k=1500)]
    short = [n for i, n in enumerate(page) if i % 100 != 7]
    wrapper = wrappers.align(page, short)
    assert len(short) * len(page) > wrappers.CELLS and [n[1][0] if n[0] == "any" else n for n in wrapper] == page
    assert [n[0] for n in wrapper].count("any") == 15 and wrappers.align(wrapper, page) == wrappers.align(wrapper, short) == wrapper


def test_wrappers_read_whole_pages():
    """The article stands behind more tokens than any limit that was once there."""
    menu = "".join(f'<li class="c{i % 7}"><a href="/{i}">m{i}</a></li>' for i in range(3000))
    pages = [f"<body><ul>{menu}</ul><div class='t'><p>text {k} of page {k}</p></div></body>" for k in range(4)]
    label = wrappers.region(wrappers.infer(pages))
    assert label == "div.t" and wrappers.extract(pages[2], label) == "text 2 of page 2"


def test_awkward_rows(spark, awkward):
    """Nulls, blanks, long texts, repeated rows and clashing columns: one row out for each row in."""
    n = len(ROWS)
    labels = spark.createDataFrame([(3, 0), (7, 1), (7, 0), (None, 1)], "doc_id long, toxic int")
    repeats = suffix_dedup.remove_repeats(awkward).collect()
    assert len(repeats) == n and {r.n_removed for r in repeats if r.doc_id == 5} == {len(LONG)}
    groups = ngram_join.jaccard_groups(awkward).collect()
    assert len(groups) == n and {r.component_id for r in groups if r.doc_id == 5} == {4}
    assert {r.component_id for r in groups if r.doc_id in (1, 2, 6)} == {1, 2, 6}
    assert mjpeg.as_media(awkward).count() == n
    assert toxicity.score(awkward, toxicity.learn(awkward, labels)).where("score between 0 and 1").count() == n
    found = language.identify(awkward, language.train_decoder(awkward.where("lang is not null").selectExpr("doc_id", "coalesce(text, '') as text", "lang"))).collect()
    assert len(found) == n and all(r.lang_pred == "und" for r in found if r.doc_id in (1, 2, 6))
    assert secrets.find(awkward, secrets.infer(awkward)).count() == n and pii.find(awkward, pii.learn(awkward)).count() == n
    assert decontaminate.leaks(awkward, spark.createDataFrame([(1, None), (None, "a b c d e")], "item_id long, text string")).count() == 0
    mixed = mixing.mix(awkward).collect()
    assert len(mixed) == n and all(r.taken <= 2 * r["size"] for r in mixed)


def test_empty_tables(spark, awkward):
    none = awkward.where("false")
    assert suffix_dedup.remove_repeats(none).count() == ngram_join.jaccard_groups(none).count() == mjpeg.as_media(none).count() == 0
    assert mixing.mix(none).count() == 0 and secrets.find(none, secrets.infer(none)).count() == 0 and pii.find(none, pii.learn(none)).count() == 0
    assert language.identify(none, language.train_decoder(none.select("doc_id", "text", "lang"))).count() == 0
    assert wrappers.main_text(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0
