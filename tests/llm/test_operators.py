"""The training-data operators against brute force, oracles and round trips, and on odd inputs."""

import hashlib
import math
import random
import re
import zlib

import numpy as np
import pytest
from conftest import rows
from pyspark.sql import functions as F

from tagkin.llm import bpe, decontaminate, kernels, licenses, linededup, media, neardup, oracles, pii, registry, secrets, toxicity, urlfilter

SCHEMA = "doc_id long, text string, n_words long, score double"
ODD = [(1, None, 1, 1.0), (2, "", 1, 1.0), (3, "x", 1, 1.0), (3, "x", 1, 1.0), (None, "a b c d e f", None, None), (5, "é😀 \x01 \x00 ١ ", 1, 1.0), (6, "word " * 5000, 1, 1.0), (6, "other", 1, 1.0)]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ODD, SCHEMA)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def equal_to(mine, other):
    mine, other = mine.copy(), other.copy()
    for c in mine.columns:
        if mine[c].dtype.kind in "if":
            mine[c], other[c] = mine[c].astype(float), other[c].astype(float)
    assert sorted(mine.columns) == sorted(other.columns)
    assert rows(mine) == rows(other)


@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_oracles(spark, sf, duck, name):
    equal_to(registry.queries()[name](spark, sf).toPandas(), duck.sql(registry.oracle_sql()[name]).df())


def base_secrets(t):
    a = r"""([Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
    o = [(m.start(), 0, f"assign:{m.start()}:{m.end()}") for m in re.finditer(a, t) if len(m.group(2)) >= 6]
    o += [(m.start(), 1, f"access:{m.start()}:{m.end()}") for m in re.finditer("AKIA[A-Z0-9]+", t) if len(m.group()) >= 20]
    o += [(m.start(), 2, f"hex:{m.start()}:{m.end()}") for m in re.finditer("[0-9a-f]+", t) if len(m.group()) >= 24]
    return ",".join(x[2] for x in sorted(o))


def test_secrets(spark, sf, tmp_path):
    r = random.Random(2)
    token = lambda n: "".join(r.choice("abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789") for _ in range(n))
    texts = [f"see {token(30)} here {i}" for i in range(60)] + ["word1word2word3word4word5word6"] + ["token:token:abcdefgh \x01 AKIA" + "A" * 16 + " é " + "deadbeef" * 3, None, ""]
    # Read from a file, as local rows would be evaluated by the optimizer.
    spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string").write.parquet(str(tmp_path / "t"))
    docs = spark.read.parquet(str(tmp_path / "t"))
    for df in (docs, spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")):
        for x in secrets.digest(secrets.scan(df)).join(df, "doc_id").collect():
            assert x["base_sha256"] == hashlib.sha256(base_secrets(x["text"] or "").encode()).hexdigest()
    found = {x["doc_id"]: x["spans"] for x in secrets.digest(secrets.scan(docs)).collect()}
    assert sum("random:4:34" in found[i] for i in range(60)) > 45 and "random" not in found[60]


def p_by_hand(value):
    """The battery in plain Python: encoding, chi-squared, runs and lag-one correlation, the smallest p three times."""
    enc = next((n, a) for n, pattern, a in secrets.ENCODINGS if re.match(pattern, value))
    text = value.lower() if enc[0] == "hex" else value.rstrip("=")
    size, x = len(enc[1]), [enc[1].index(c) for c in text]
    n = len(x)
    tail = lambda z: 1 / (1 + math.exp(1.5976 * max(-9, min(9, z)) + 0.070566 * max(-9, min(9, z)) ** 3))
    chi = max(0.0, sum((x.count(s) - n / size) ** 2 / (n / size) for s in range(size)))
    z_chi = ((chi / (size - 1)) ** (1 / 3) - (1 - 2 / (9 * (size - 1)))) / math.sqrt(2 / (9 * (size - 1)))
    up = [v >= size / 2 for v in x]
    runs, n1 = 1 + sum(a != b for a, b in zip(up, up[1:])), sum(up)
    mean = 2 * n1 * (n - n1) / n + 1
    spread = (mean - 1) * (mean - 2) / (n - 1)
    z_runs = (runs - mean) / math.sqrt(spread) if spread > 0 else 9.0
    m = sum(x) / n
    total = sum((v - m) ** 2 for v in x)
    z_serial = (sum((a - m) * (b - m) for a, b in zip(x, x[1:])) / total + 1 / n) * math.sqrt(n) if total else 9.0
    return enc[0], min(1.0, 3 * min(tail(z_chi), 2 * tail(abs(z_runs)), 2 * tail(abs(z_serial))))


def test_secrets_added_spans(spark, tmp_path):
    """p-values by hand, and recall and precision of the battery where random and made-up long tokens stand in equal numbers."""
    r = random.Random(11)
    sets = ["0123456789abcdef", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567", "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789"]
    # Of hexadecimal, the capitals: small letters are a strict format.
    random_ = ["".join(r.choice(sets[i % 3]) for _ in range(r.randint(30, 60))) for i in range(300)]
    random_ = [t.upper() if i % 3 == 0 else t for i, t in enumerate(random_)]
    words = ["user", "order", "table", "report", "page", "index", "final", "draft", "north", "summer"]
    made = [("_" if i % 2 else "-").join(f"{r.choice(words)}{r.randint(1, 9)}" for _ in range(r.randint(5, 8))) for i in range(150)] + ["".join(f"{r.choice(words).title()}{r.randint(0, 9)}" for _ in range(6)) for _ in range(150)]
    spark.createDataFrame([(i, f"so {t} ends") for i, t in enumerate(random_ + made)], "doc_id long, text string").write.parquet(str(tmp_path / "t"))
    docs = spark.read.parquet(str(tmp_path / "t"))
    seen = 0
    for x in secrets.candidates(docs, "text").collect():
        for c in x["random_"] or []:
            enc, p = p_by_hand(x["text"][c["start"] : c["stop"]])
            assert c["enc"] == enc and abs(c["p"] - p) < 1e-6
            seen += 1
    assert seen > 500
    hit = {x["doc_id"] for x in secrets.scan(docs).collect() if any(y["kind"] == "random" for y in x["spans"])}
    true, false = len([i for i in hit if i < 300]), len([i for i in hit if i >= 300])
    print("secrets added: recall", true / 300, "precision", true / max(1, true + false))
    assert true >= 0.8 * 300 and true >= 0.9 * (true + false)


def luhn(d):
    return sum((lambda v: v // 10 + v % 10)(int(c) * (1 + i % 2)) for i, c in enumerate(reversed(d))) % 10 == 0


def base_pii(t):
    o = [(m.start(), 0, f"email:{m.start()}:{m.end()}") for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)]
    o += [(m.start(), 1, f"ip:{m.start()}:{m.end()}") for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t) if max(map(int, m.group().split("."))) <= 255]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t):
        d = re.sub("[ -]", "", m.group())
        if 12 <= len(d) <= 19 and luhn(d):
            o.append((m.start(), 2, f"card:{m.start()}:{m.end()}"))
    o += [(m.start(), 3, f"phone:{m.start()}:{m.end()}") for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t) if 9 <= len(re.sub("[^0-9]", "", m.group())) <= 15]
    return ",".join(x[2] for x in sorted(o))


def test_pii(spark, tmp_path):
    r = random.Random(3)
    parts = list("0123456789") * 2 + list("..--  +()@@ab_%") + ["555", "a@b.c", "1.2.3.4", "256.1.1.1", "0001.2.3.4", "4041894974608795", "4041 8949 7460 8795", "+1 (988) 555-2485", "é😀", "b.c_d@e.f", "joe (at) mail.com "]
    data = [(i, "".join(r.choice(parts) for _ in range(50))) for i in range(300)] + [(-1, None), (-2, ""), (-3, "call +1 (988) 555-2485 or a@b.org.")]
    spark.createDataFrame(data, "doc_id long, text string").write.parquet(str(tmp_path / "t"))
    docs = spark.read.parquet(str(tmp_path / "t"))
    found = pii.scan(docs)
    for x in pii.digest(found).join(docs, "doc_id").collect():
        assert x["base_sha256"] == hashlib.sha256(base_pii(x["text"] or "").encode()).hexdigest()
    assert pii.redact(found).where("doc_id = -3").first()["redacted"] == "call [phone] or [email]."


def test_trees():
    cells = np.array([[a, b] for a in range(4) for b in range(4)])
    yes = np.where((cells[:, 0] > 1) & (cells[:, 1] > 1), 90, 10).astype(float)
    model = pii.fit(cells, yes, np.full(16, 100.0), yes, np.full(16, 100.0))
    m = model.margin(cells)
    assert m[yes == 90].min() > m[yes == 10].max() and model.thresholds == [None] * 3


#: Lines unlike those of the training patterns: (text, personal value or none).
UNSEEN = [
    ("Ring us, tel. (555) 123-4567!", "(555) 123-4567"), ("Please call 555-987-6543 before noon", "555-987-6543"), ("Mobil: 0171 555 1234", "0171 555 1234"), ("fax 030/1234567", "030/1234567"), ("phone 555 867 5309 rings", "555 867 5309"),
    ("His SSN was 078-05-1120, he said", "078-05-1120"), ("passport 123456789, valid", "123456789"), ("contact anna.smith (at) mailhouse.com", "anna.smith (at) mailhouse.com"), ("bob [at] uni.edu answers", "bob [at] uni.edu"), ("write: kim99(at)post.org", "kim99(at)post.org"),
    ("IBAN DE44500105175407324931", "DE44500105175407324931"), ("the account GB29NWBK60161331926819 is new", "GB29NWBK60161331926819"), ("account FR1420041010050500013", "FR1420041010050500013"),
    ("Order 20394857 left the house", None), ("From 1987 1992 until then", None), ("Version 2.0.14 1 is out", None), ("ISBN 978-3-16-148410-0", None), ("It cost 199.90 249.90 each", None), ("Machine AB12CDEFGH345678 stopped", None),
    ("On 12-05-2019 it rained", None), ("we looked (at) the.end of it", None), ("1048576000 bytes were written", None), ("the lines 100-200 300", None), ("a batch 88-1234-77 came", None), ("Team scored (12) 100/200 there", None), ("2021/05/06 10.30 was noted", None),
]


def test_pii_added_spans(spark, tmp_path):
    """Spans beyond the strict formats on lines that no training pattern makes: recall and precision."""
    spark.createDataFrame([(i, t) for i, (t, _) in enumerate(UNSEEN)], "doc_id long, text string").write.parquet(str(tmp_path / "t"))
    found = {r["doc_id"]: [r["text"][x["start"] : x["stop"]] for x in r["spans"] if x["kind"] in pii.ADDED] for r in pii.scan(spark.read.parquet(str(tmp_path / "t"))).collect()}
    hit = [i for i, (t, v) in enumerate(UNSEEN) if v and any(v in x or x in v and len(x) > len(v) * 0.8 for x in found[i])]
    false = [t for i, (t, v) in enumerate(UNSEEN) if not v and found[i]]
    personal = sum(v is not None for _, v in UNSEEN)
    print("pii added: recall", len(hit) / personal, "precision", len(hit) / (len(hit) + len(false)), [t for i, (t, v) in enumerate(UNSEEN) if v and i not in hit], false)
    assert len(hit) >= 0.8 * personal and len(hit) >= 0.9 * (len(hit) + len(false))


def test_neardup(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    base = [f"w{i}" for i in range(60)]
    more = [(10_000 + i, " ".join(base[:40] + [f"z{i}"] + base[40:])) for i in range(40)] + [(20_000, "a b"), (20_001, "A  b\n"), (20_002, None), (20_003, " \t")]
    docs = docs.unionByName(spark.createDataFrame(more, "doc_id long, text string"))
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    sets = {}
    for d, t in texts.items():
        w = re.findall("[^\x20\x09-\x0d]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or ""))
        sets[d] = {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()
    comp = {d: d for d in sets}

    def top(x):
        while comp[x] != x:
            x = comp[x]
        return x

    where = {}
    for d, s in sets.items():
        for x in s:
            where.setdefault(x, []).append(d)
    for d, s in sets.items():
        for o in {o for x in s for o in where[x] if o < d}:
            same = len(s & sets[o])
            if 100 * same >= 80 * (len(s) + len(sets[o]) - same):
                a, b = sorted((top(d), top(o)))
                comp[b] = a
    old = neardup.LEAST_FREQUENT, neardup.MOST_MEMBERS
    try:
        for neardup.LEAST_FREQUENT, neardup.MOST_MEMBERS in ((16, 2048), (3, 8)):
            got = neardup.find(docs).collect()
            assert {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in got} == {d: (len(s), top(d)) for d, s in sets.items()}
    finally:
        neardup.LEAST_FREQUENT, neardup.MOST_MEMBERS = old


def brute_links(texts):
    """Sets of the texts and the pairs of ids that link."""
    sets = {d: {tuple(w[i : i + 5]) for i in range(len(w) - 4)} for d, w in ((d, t.split()) for d, t in texts.items())}
    return sets, {(a, b) for a in sets for b in sets if a < b and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b])}


def comps(ids, links):
    top = {d: d for d in ids}

    def root(x):
        while top[x] != x:
            x = top[x]
        return x

    for a, b in links:
        a, b = sorted((root(a), root(b)))
        top[b] = a
    return {d: root(d) for d in ids}


def test_small_tables_are_few_files(spark, tmp_path):
    """The rounds of the components write a file each where edges are few, whatever the number of partitions."""
    from tagkin.llm.shared import Scratch

    had = {k: spark.conf.get(k) for k in ("spark.sql.shuffle.partitions", "spark.sql.adaptive.coalescePartitions.enabled")}
    scratch = Scratch(spark, "few")
    scratch.root = str(tmp_path / "few")
    r = random.Random(2)
    keys = r.sample(range(10**6), 60)
    edges = [(a, b) for a, b in zip(keys, keys[1:]) if keys.index(a) % 20 != 19] + [(keys[0], keys[0])]
    try:
        spark.conf.set("spark.sql.shuffle.partitions", 13)
        spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", False)
        got = {x["key"]: x["comp"] for x in neardup.components(spark.createDataFrame(edges, "a long, b long"), scratch).collect()}
    finally:
        for k, v in had.items():
            spark.conf.set(k, v)
    assert got == {k: min(keys[i - i % 20 : i - i % 20 + 20]) for i, k in enumerate(keys)}
    written = [len(list(d.glob("part-*"))) for d in (tmp_path / "few").iterdir()]
    assert len(written) >= 3 and max(written) == 1


def test_workers_let_go_of_other_operators(monkeypatch):
    """A worker that has encoded holds no codec once it reads texts for another operator."""
    import pyarrow as pa

    from tagkin.llm import shared

    assert shared.HELD["bpe"] is bpe._codecs
    monkeypatch.setitem(shared.HELD, "bpe", {"some": object()})
    monkeypatch.setitem(shared.HELD, "own", {"some": 1})
    shared.release("own")
    assert shared.HELD["bpe"] == {} and shared.HELD["own"]
    shared.HELD["bpe"]["some"] = object()
    batch = pa.RecordBatch.from_arrays([pa.array(["a b", None, "c" * 30, ""])], ["text"])
    got = [(r.num_rows, bytes(d)) for r, d, _, _ in kernels.chunks([batch], size=8)]
    assert b"".join(d for _, d in got) == b"a b" + b"c" * 30 and sum(n for n, _ in got) == 4
    assert shared.HELD["bpe"] == {}
    # Fifty times a chunk, twice, is well within what is left of an executor beside its JVM.
    assert 2 * 50 * kernels.CHUNK_BYTES <= 100 << 20


def test_neardup_group_near_the_limit(spark):
    """One text edited so that many pairs just fail: few pairs in the first traversal, each of the rest once, and no component lost."""
    r = np.random.default_rng(7)
    base = [f"w{i}" for i in range(90)]
    texts = {}
    for i in range(60):
        words = list(base)
        for at in r.choice(90, int(r.integers(1, 6)), replace=False):
            words[at] = f"z{i}x{at}"
        texts[i] = " ".join(words)
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    _, links = brute_links(texts)
    want = comps(texts, links)
    old = neardup.MOST_MEMBERS
    try:
        for neardup.MOST_MEMBERS in (2048, 8):
            scratch = neardup.Scratch(spark, "once")
            rows_, labels = neardup._labelled(docs, scratch, "doc_id", "text", 80)
            ids = {x["key"]: x["id"] for x in rows_.collect()}
            got = {ids[x["key"]]: x["comp"] for x in labels.collect()}
            groups = {}
            for d in texts:
                groups.setdefault(got.get(d, ("alone", d)), set()).add(d)
            assert {frozenset(g) for g in groups.values()} == {frozenset(d for d in texts if want[d] == c) for c in set(want.values())}
            # Keys, of which each has one row, met in one block and left once.
            nodes = rows_.select("key", "n", "sig").distinct()
            blocks = neardup._blocks(neardup._members(rows_, scratch), scratch, 80)
            none = spark.createDataFrame([], "key long, comp long")
            every = blocks.select("k", "g").distinct()
            pairs = [tuple(sorted((ids[p["a"]], ids[p["b"]]))) for p in neardup._rest(blocks, nodes, none, every, 80).collect()]
            assert len(pairs) == len(set(pairs)) and links and links <= set(pairs)
    finally:
        neardup.MOST_MEMBERS = old


def test_neardup_trees_find_the_links(spark, sf):
    """Every pair that is verified comes from a traversal: no link by another way, and far fewer pairs than a group of copies has."""
    base = [f"w{i}" for i in range(200)]
    texts = {i: " ".join(base[:i] + [f"z{i}"] + base[i:]) for i in range(150)}
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    scratch = neardup.Scratch(spark, "trees")
    rows_ = neardup.describe(docs, np.zeros(0, np.uint64), "doc_id", "text", 80)
    members = neardup._members(rows_, scratch)
    blocks = neardup._blocks(members, scratch, 80)
    sent = neardup._first(blocks, rows_.select("key", "n", "sig"), members, 80).collect()
    per_block = {}
    for x in sent:
        per_block.setdefault((x["k"], x["g"]), []).append((x["a"], x["b"]))
    sizes = {(x["k"], x["g"]): x["c"] for x in blocks.collect()}
    assert all(len(p) < sizes[b] for b, p in per_block.items())
    ids = {x["key"]: x["id"] for x in rows_.collect()}
    assert len(set(comps(texts, {(ids[a], ids[b]) for p in per_block.values() for a, b in p}).values())) == 1


def test_forest_is_exact():
    r = np.random.default_rng(4)
    base = [np.unique(r.integers(0, 1 << 63, 80, dtype=np.uint64)) for _ in range(6)]
    groups = [[np.unique(np.concatenate([b[r.random(len(b)) > 0.07], r.integers(0, 1 << 63, 4, dtype=np.uint64)])) for _ in range(int(r.integers(1, 50)))] for b in base]
    flat = [t for g in groups for t in g]
    block = np.repeat(np.arange(len(groups)), [len(g) for g in groups])
    sig = np.stack([neardup._folded(neardup._signature(t, 80), 64) for t in flat])
    old, seen = neardup.SLICE_WORDS, []
    try:
        for neardup.SLICE_WORDS in (old, 1):
            forest = neardup.Forest(block, np.array([len(t) for t in flat]), sig, np.arange(len(flat)), seen)
            got = {tuple(sorted((int(p), int(q)))) for x, y, _ in forest.pairs(80) for p, q in zip(x, y)}
            x, y, met = forest.spanning(80, lambda x, y: np.ones(len(x), bool))
            assert met.sum() == len(got) and {tuple(sorted(p)) for p in zip(x.tolist(), y.tolist())} <= got
            assert comps(range(len(flat)), got) == comps(range(len(flat)), zip(x.tolist(), y.tolist()))
            for i in range(len(flat)):
                for j in range(i):
                    same = len(np.intersect1d(flat[i], flat[j]))
                    if block[i] == block[j] and 100 * same >= 80 * (len(flat[i]) + len(flat[j]) - same):
                        assert (j, i) in got
    finally:
        neardup.SLICE_WORDS = old
    assert any(left < met for level, met, left in seen if level)


def test_line_dedup_marks_runs(spark):
    run = "\n".join(" ".join(f"r{i}{j}" for j in range(20)) for i in range(3))
    short = " ".join(f"s{j}" for j in range(30))
    df = spark.createDataFrame([(1, f"head\n{run}\nmid\n{short}"), (2, f"{short}\nelse\n{run}\n\ntail"), (3, f"{run}\n{run}"), (4, None), (5, "")], "doc_id long, text string")
    got = {r["doc_id"]: r["text"] for r in linededup.dedup(df).collect()}
    assert got[1] == f"head\n{run}\nmid\n{short}" and got[2] == f"{short}\nelse\n\ntail" and got[3] == "" and got[4] is None and got[5] == ""


def test_toxicity(spark, sf, tmp_path):
    r = random.Random(9)
    say = lambda n: " ".join(r.choice(["alpha", "beta", "gamma", "delta"]) + str(r.randint(0, 30)) for _ in range(n))
    data = [(i, f"{say(12)}. {say(5)} {'vile' + r.choice(['ness', 'ly', '']) if i % 4 == 0 else say(1)} {say(4)}. {say(9)}.", int(i % 4 == 0)) for i in range(400)]
    docs = spark.createDataFrame(data, "doc_id long, text string, toxic int")
    model = toxicity.train(docs.drop("toxic"), docs.where(~toxicity.held_out()))
    got = toxicity.score(docs, model).where(toxicity.held_out()).collect()
    assert all((x["score"] >= 0.5) == bool(x["toxic"]) for x in got) and any(x["toxic"] for x in got)
    bad = next(x for x in got if x["toxic"])
    cut = bad["text"].encode()[bad["offending"][0]["first"] : bad["offending"][0]["last"]].decode()
    assert "vile" in cut and len(cut) < len(bad["text"]) / 2
    assert all(x["h"] == (zlib.crc32(str(x["doc_id"]).encode()) % 5 == 0) for x in docs.select("doc_id", toxicity.held_out().alias("h")).collect())


def test_licenses(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    text = licenses.TEMPLATES[0][1]
    docs = docs.unionByName(spark.createDataFrame([(-1, f"x. Under the MIT-license, under the mit license {text.upper()}"), (-2, "Apache license version 2.0 cc by nc"), (-3, "licence text")], "doc_id long, text string"))
    for r in licenses.scan(docs).collect():
        w = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in r["text"] or ""))
        hits = [(i, label) for p, label in licenses.BASE_PHRASES.items() for i in range(len(w)) if w[i : i + len(p.split())] == p.split()]
        assert (r["n_words"], r["n_base"]) == (len(w), len(hits))
        assert (r["first_word"], r["last_word"]) == ((min(hits)[0], max(hits)[0]) if hits else (None, None))
        assert r["base_labels"] == sorted({x for _, x in hits}) and set(r["base_labels"]) <= set(r["labels"]) and 0 <= r["score"] <= 1
        if r["doc_id"] == -1:
            assert "mit-text" in r["labels"] and r["n_base"] == 2


def test_licenses_added_labels(spark):
    """Notices with words dropped, put in or broken over commented lines, and texts of the same words that are no notice."""
    r = random.Random(5)
    data, want = [], {}
    for label, text, keys in licenses.TEMPLATES:
        held = {w for k in keys for w in k.split()}
        for way in range(6):
            w = text.split()
            if way in (1, 3):
                w.pop(r.choice([i for i, x in enumerate(w) if x not in held]))
            if way in (2, 3):
                w.insert(r.choice([0, len(w)]), "indeed")
            if way == 4:
                w = [x.upper() for x in w]
            body = "\n# ".join(" ".join(w[i : i + 7]) for i in range(0, len(w), 7)) if way >= 3 and not any(k not in " ".join(w).lower() for k in keys) else ", ".join([" ".join(w)])
            want[len(data)] = label
            data.append((len(data), f"some words before. {body}; and after"))
        for way in range(4):
            w = text.split()
            r.shuffle(w)
            data.append((len(data), " ".join(w) if way < 2 else " and then ".join([*keys, "nothing more"])))
    found = {x["doc_id"]: set(x["labels"]) - set(licenses.BASE_PHRASES.values()) for x in licenses.scan(spark.createDataFrame(data, "doc_id long, text string")).collect()}
    true = sum(want[i] in found[i] for i in want)
    false = sum(len(found[i] - {want.get(i)}) for i in found)
    print("licenses added: recall", true / len(want), "precision", true / max(1, true + false))
    assert true >= 0.9 * len(want) and true >= 0.9 * (true + false)


def test_bpe_query_on_documents(spark):
    """Every document of sf0.01 as the tokenizers library has it."""
    from tagkin._tokenizer_assets import path
    from tokenizers import Tokenizer

    sf = "/root/testdata/sf0.01"
    theirs = Tokenizer.from_file(path("byte_bpe_50k.json"))
    theirs.no_truncation(), theirs.no_padding()
    texts = {r["doc_id"]: r["text"] or "" for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    got = registry.queries()["op8_bpe"](spark, sf).collect()
    assert len(got) == len(texts)
    for r in got:
        ids = theirs.encode(texts[r["doc_id"]], add_special_tokens=False).ids
        back = theirs.decode(ids, skip_special_tokens=False)
        assert (r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) == (len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256(back.encode()).hexdigest())


def test_bpe():
    from tagkin._tokenizer_assets import path
    from tokenizers import Tokenizer

    ours, theirs = bpe.codec("test", bpe.load(path("byte_bpe_50k.json"))), Tokenizer.from_file(path("byte_bpe_50k.json"))
    r = random.Random(1)
    parts = ["a", "aa", "the", " ", "  ", "\n", "<|endoftext|>", "é", "漢", "😀", "\x1c", "\x85", "\u2003", "1", "'s", "'S", "_", "...", "\u0300", "Ⅷ", "ing", "tion", "xqz"]
    for s in ["", "a" * 3000, *("".join(r.choice(parts) for _ in range(r.randint(0, 30))) for _ in range(2000))]:
        raw = ours.encode(s)
        assert np.frombuffer(raw, "<u4").tolist() == theirs.encode(s, add_special_tokens=False).ids
        assert ours.decode(raw) == s == theirs.decode(np.frombuffer(raw, "<u4").tolist(), skip_special_tokens=False) or not s.strip()


def test_media(spark, odd):
    got = media.fingerprint(odd, keep_media=True).collect()
    for r in got:
        payload = media.read_back(bytes(r["media"]))
        assert len(payload) == r["payload_bytes"] and len(payload) % 64 == 0 and payload
        assert r["payload_sha256"] == hashlib.sha256(payload).hexdigest() and r["tail_crc32"] == zlib.crc32(payload[-64:])
        assert r["media_sha256"] == hashlib.sha256(bytes(r["media"])).hexdigest() and r["media_bytes"] == len(r["media"])
    t = np.arange(8000)
    frame, bin_ = media.peaks(np.clip(128 + 60 * np.sin(2 * np.pi * t * 1000 / 8000), 0, 255).astype(np.uint8))
    assert set(bin_.tolist()) & {32}


def test_media_by_hand(spark):
    """Spectra by the sum that defines them, peaks and pairs in plain loops, over texts long and short."""
    r = random.Random(6)
    texts = ["", "abc", "".join(r.choice("ab cd\n") for _ in range(2000)), "xyz " * 400, "é" * 300]
    got = {x["doc_id"]: x for x in media.fingerprint(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    n = np.arange(media.FRAME)
    bins = np.exp(-2j * np.pi * np.outer(np.arange(media.FRAME // 2 + 1), n) / media.FRAME)
    window = 0.5 - 0.5 * np.cos(2 * np.pi * n / (media.FRAME - 1))
    for i, text in enumerate(texts):
        raw = text.encode()
        x = np.frombuffer(raw + bytes(max(64, -(-len(raw) // 64) * 64) - len(raw)), np.uint8).astype(float) - 128
        count = 1 + max(0, -(-(len(x) - media.FRAME) // media.HOP))
        x = np.concatenate([x, np.zeros(count * media.HOP + media.FRAME)])
        power = np.array([np.abs(bins @ (x[t * media.HOP : t * media.HOP + media.FRAME] * window)) ** 2 for t in range(count)])
        strong = {}
        for t in range(count):
            for band, (a, b) in enumerate(zip(media.BANDS, media.BANDS[1:])):
                strong[t, band] = (power[t, a:b].max(), a + int(power[t, a:b].argmax()))
        peaks = [(t, strong[t, band][1]) for t in range(count) for band in range(4) if strong[t, band][0] > media.STRENGTH * power[t, 1:].mean() and all(strong[t, band][0] >= strong[o, band][0] * (1 - 1e-5) for o in range(max(0, t - media.NEAR), min(count, t + media.NEAR + 1)))]
        pairs = sorted((t, a << 14 | b << 6 | u - t) for k, (t, a) in enumerate(peaks) for u, b in peaks[k + 1 : k + 1 + media.FAN] if u - t <= media.REACH)
        mine = list(zip(got[i]["fp_time"], got[i]["fp_code"]))
        # Single precision may turn a tie between equal frames.
        assert len(set(mine) ^ set(pairs)) <= 0.02 * max(1, len(pairs)), (i, len(mine), len(pairs))
    assert sum(x["n_peaks"] for x in got.values()) > 5


def test_cascade_is_exact(spark):
    keys = spark.range(3000).select(F.concat(F.lit("k"), "id").alias("key"))
    listed = spark.range(0, 3000, 37).select(F.concat(F.lit("k"), "id").alias("key"))
    listed = listed.unionByName(spark.createDataFrame([("outside",), (None,)], "key string"))
    old = urlfilter.MOST_BITS
    try:
        for urlfilter.MOST_BITS in (old, 100):
            c = urlfilter.build(keys, listed)
            rows_ = keys.select("key", F.xxhash64("key").alias("a"), F.xxhash64("key", F.lit(1)).alias("b")).toPandas()
            got = c.member(rows_["a"].to_numpy().view(np.uint64), rows_["b"].to_numpy().view(np.uint64))
            assert {k for k, m in zip(rows_["key"], got) if m} == {f"k{i}" for i in range(0, 3000, 37)}
            assert (len(c.parts) > 1) == (urlfilter.MOST_BITS == 100)
    finally:
        urlfilter.MOST_BITS = old


def test_urls(spark):
    urls = ["http://EXAMPLE.org/en/12?x", "http://sub.example.org/es/", "http://example.org", "http://example.org/en/2", "x://com/fr/a", "x://a.com/de/#", "http://www.casino-win.net/", "nothing", None, "", "a://b://c/d", "http://notexample.org/es/"]
    df = spark.createDataFrame([(i, u) for i, u in enumerate(urls)], "page_id long, url string")
    got = {r["page_id"]: (r["rule"], r["verdict"]) for r in urlfilter.judge(df).collect()}
    assert [got[i] for i in range(len(urls))] == [("example.org/en/1", "block"), ("example.org/es/", "block"), (None, "allow"), ("org/", "allow"), ("com/fr/", "allow"), ("com/de/", "block"), (None, "block"), (None, "allow"), (None, "allow"), (None, "allow"), (None, "allow"), ("org/", "allow")]


def test_decontaminate_blocks(spark, sf):
    docs, bench = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "benchmark"))
    bench = bench.unionByName(spark.createDataFrame([(900, "short item"), (901, ""), (902, None), (903, "short item")], "item_id long, text string"))
    docs = docs.select("doc_id", "text").unionByName(spark.createDataFrame([(-1, "a short item. Short ITEM")], "doc_id long, text string"))
    one, many = (decontaminate.digest(decontaminate.find(docs, bench, block_bytes=b)).toPandas() for b in (1 << 24, 2000))
    assert rows(one) == rows(many)
    r = one[one.doc_id == -1].iloc[0]
    assert (r.n_words, r.n_hit, r.n_items, bool(r.contaminated)) == (5, 4, 2, True)
    assert r.items_sha256 == hashlib.sha256(b"900,903").hexdigest()


def test_odd_inputs(spark, odd, empty):
    """Nulls, empty and long texts, repeated rows, clashing columns, no rows: a row in, a row out."""
    from tagkin._tokenizer_assets import path

    bench = spark.createDataFrame([(1, "word word word")], "item_id long, text string")
    labels = spark.createDataFrame([(3, 1), (6, 0), (None, 1)], "doc_id long, toxic int")
    runs = {
        "toxicity": lambda d: toxicity.score(d, toxicity.train(d, labels)),
        "secrets": secrets.scan,
        "neardup": neardup.find,
        "lines": linededup.dedup,
        "licenses": licenses.scan,
        "pii": pii.scan,
        "urls": lambda d: urlfilter.judge(d.withColumnRenamed("text", "url")),
        "bpe": lambda d: bpe.encode_decode(d, path("byte_bpe_50k.json")),
        "decontaminate": lambda d: decontaminate.find(d, bench),
        "media": media.fingerprint,
    }
    for name, run in runs.items():
        assert run(odd).count() == len(ODD), name
        assert run(empty).count() == 0, name


def test_words_kernel():
    data = "Ab c\x01é1 ,ß".encode()
    raw = np.frombuffer(data + data, np.uint8)
    w = kernels.words(raw, np.array([0, len(data)]), np.array([len(data), 2 * len(data)]), kernels.ALNUM)
    assert [w.text(i, i + 1).decode() for i in range(len(w.start))] == ["ab", "c", "é1", "ß"] * 2
    assert w.hash[:4].tolist() == w.hash[4:].tolist() and w.first.tolist() == [0, 4, 8]
