"""Each text operator against a plain version of its contract, and on nulls, empty and very long texts, ties, repeats, empty tables, clashing names."""

import collections
import hashlib
import html
import html.parser
import math
import random
import re
import sys
import time
import zlib

import corpus_pipeline
import numpy as np
import pytest
import xxhash
from conftest import DATA, rows
from pyspark.sql import functions as F
from roadmend.llm import classlm, decontaminate, linking, mainhtml, mixing, pii, quality, queries, shard, simhash, urls, windows
from roadmend.llm.common import LOWER, table

sys.set_int_max_str_digits(0)
SF, SF2 = f"{DATA}/sf0.001", f"{DATA}/sf0.01"
DOCS = "doc_id long, text string, lang string, source string, n_chars long"
PASSAGE = " ".join(f"w{i}" for i in range(60))
HARD = [
    None, "", " \t\n", "one", "one two", "one two three", "ONE two Three FOUR five", PASSAGE, PASSAGE, f"Start {PASSAGE} end of it", f"{PASSAGE} {PASSAGE}", "same same " * 400, "é \u00a0x\u2003y ß\u0130I", "x" * 20_000, "word " * 30_000,
    "a@b.com%x@c.d e@f.g.h. 1.2.3.4.5.6.7.8 300.1.1.1 +1 (386) 555-3733 4242 4242 4242 4242", "9" * 5000 + ".1.1.1 +" + "1 " * 4000, "\U0001f600 a@b.c \U0001f600 1.1.1.1\x0bq", "line\nline\nline\nother #$%\n\n\n",
]


def hard(spark, repeat=True):
    own = [(i, t, "en" if i % 3 else None, f"s{i % 4}", 0) for i, t in enumerate(HARD)]
    if repeat:
        own += [own[7], own[9], (None, PASSAGE, None, None, None), (None, "no id", None, None, None)]
    return spark.createDataFrame(own, DOCS)


def docs(spark, sf=SF2):
    return spark.read.parquet(f"{sf}/documents.parquet")


def words(text):
    return (text or "").encode().split()


def test_settings_are_the_contracts():
    assert simhash.QUERY == simhash.Shape(4, (42,), 64, 4) and simhash.COPIES.shingle == 5 and windows.WINDOW == 50 and decontaminate.WINDOW == 13 and quality.REPEAT == 8


# 1


def fingerprint(text):
    w = (text or "").encode().translate(LOWER).split()
    if not w:
        return 0
    h = [xxhash.xxh64_intdigest(b" ".join(w[i : i + 4]), 42) for i in range(max(1, len(w) - 3))]
    ones = np.zeros(64, int)
    for b in range(64):
        ones[b] = np.count_nonzero(np.array(h, np.uint64) & np.uint64(1 << b))
    return sum(1 << b for b in range(64) if 2 * ones[b] > len(h))


def classes(prints):
    """Smallest id reachable by links of four bits or fewer, by comparing all."""
    ids = sorted(prints, key=lambda d: d)
    u = sorted(set(prints.values()))
    a = np.array(u, np.uint64)
    root = list(range(len(u)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in range(len(u)):
        for j in np.flatnonzero(np.bitwise_count(a[i + 1 :] ^ a[i]) <= 4) + i + 1:
            x, y = find(i), find(int(j))
            root[max(x, y)] = min(x, y)
    at, first = {v: i for i, v in enumerate(u)}, {}
    for d in ids:
        first.setdefault(find(at[prints[d]]), d)
    return {d: first[find(at[prints[d]])] for d in ids}


def test_every_pair_within_the_radius_meets():
    masks = [m & (1 << 64) - 1 for m in simhash.masks()]
    rng = random.Random(3)
    assert len(masks) == 31
    for _ in range(5000):
        d = sum(1 << b for b in rng.sample(range(64), rng.randint(1, 4)))
        assert any(not d & m for m in masks)


@pytest.mark.parametrize("bucket", [simhash.BUCKET, 3])
def test_simhash_links(spark, bucket):
    rng = random.Random(5)
    centre = rng.getrandbits(64)
    values = {i: centre ^ sum(1 << b for b in rng.sample(range(64), rng.randint(0, 7))) for i in range(300)} | {300 + i: rng.getrandbits(64) for i in range(200)}
    prints = spark.createDataFrame([(v - (1 << 64) if v >> 63 else v,) for v in set(values.values())], "fp0 long").withColumn("node", F.col("fp0"))
    roots = {r.node % (1 << 64): r.root % (1 << 64) for r in linking.components(simhash.near_links(prints, bucket=bucket)).collect()}
    same = lambda a, b: roots.get(a, a) == roots.get(b, b)
    want = classes(values)
    assert all(same(values[d], values[c]) for d, c in want.items())
    assert len({roots.get(v, v) for v in values.values()}) == len(set(want.values()))


def test_wide_fingerprints_meet_within_their_radius():
    """Any 19 differing bits of 128 leave a part with 4 at most, and one of the part's masks hides these."""
    masks, rng, shape = simhash.masks(simhash.COPIES.part_radius, 32), random.Random(8), simhash.COPIES
    assert (shape.parts, shape.part_radius, len(masks)) == (4, 4, 31)
    for _ in range(3000):
        d = sum(1 << b for b in rng.sample(range(128), rng.randint(1, shape.radius)))
        assert any(not (d >> at & 0xFFFFFFFF) & m for at in range(0, 128, 32) for m in masks)


def test_near_copies_are_left_out_and_others_kept(spark):
    """Copies with every sixtieth word changed go with their original; documents that share half their words stay."""
    rng = random.Random(9)
    vocabulary = [f"{a}{b}{c}" for a in "bdfgklmnprst" for b in "aeiou" for c in ("", "n", "r", "st")]
    text = lambda k: rng.choices(vocabulary, k=k)
    own, n, wanted = [], 0, set()
    for g in range(60):
        base = text(300)
        own.append((n, " ".join(base), "en", "s", 0))
        wanted.add(n)
        for c in range(3):
            copy = [w if i % 60 != 7 * c or rng.random() < 0.3 else rng.choice(vocabulary) for i, w in enumerate(base)]
            own.append((n + 1 + c, " ".join(copy), "en", "s", 0))
        other = " ".join(base[:150] + text(150))
        own.append((n + 4, other, "en", "s", 0))
        wanted.add(n + 4)
        n += 5
    own.append((1, "another text under the id of a copy", "en", "s", 0))
    kept = [r.doc_id for r in simhash.keep_first(spark.createDataFrame(own, DOCS)).collect()]
    assert wanted <= set(kept) and kept.count(1) == 1
    assert len(set(kept) - wanted - {1}) < 0.12 * 180


def test_simhash_documents(spark):
    for df in (docs(spark), hard(spark, repeat=False)):
        got = {r.doc_id: r for r in simhash.near_duplicates(df).collect()}
        prints = {r.doc_id: fingerprint(r.text) for r in df.collect()}
        want = classes(prints)
        assert {d: (r.fingerprint, r.component_id) for d, r in got.items()} == {d: (f"{prints[d]:016x}", want[d]) for d in prints}
    kept = simhash.keep_first(hard(spark))
    assert kept.columns == hard(spark).columns and {r.doc_id for r in kept.where("text is null or trim(text) = ''").collect()} == {0}
    assert simhash.near_duplicates(hard(spark).where("false")).count() == 0


# 2


def test_raking_meets_the_marginals(spark):
    got = mixing.sampled(docs(spark)).toPandas()
    tokens = got.n_tokens * got.factor.fillna(0)
    for side in mixing.SIDES:
        n = got.groupby(side).n_tokens.sum() ** mixing.TEMPER
        share = tokens.groupby(got[side]).sum() / tokens.sum()
        assert np.allclose(share, n / n.sum(), atol=2e-5), side
    assert abs((got.n_tokens * got.probability).sum() / got.n_tokens.sum() - mixing.BUDGET) < 0.01
    plain = {s: got.groupby(s).n_tokens.sum() for s in mixing.SIDES}
    cells = got.groupby(mixing.SIDES).n_tokens.sum().astype(float)
    w = cells.copy()
    for _ in range(200):
        for i, s in enumerate(mixing.SIDES):
            t = plain[s] ** mixing.TEMPER
            w *= (t / t.sum() * cells.sum() / w.groupby(level=i).sum()).reindex(w.index.get_level_values(i)).to_numpy()
    factor = got.groupby(mixing.SIDES).factor.first()
    assert np.allclose((w / cells)[cells > 0], factor[cells > 0], rtol=1e-4)


def test_topics_follow_words_and_are_learned_from_all_documents(spark):
    """Two vocabularies in one language, mixed with common words, come apart; a plain version gives the same topics."""
    rng = random.Random(6)
    kinds = [[f"{a}{i}ing" for i in "abc"] for a in ("river", "engine")]
    common = ["about", "because", "through", "which", "the", "of", "and"]
    own = [(i, " ".join(rng.choices(kinds[i % 2], k=30) + rng.choices(common, k=30)), "en", "s", 0) for i in range(200)]
    got = {r.doc_id: r.topic for r in mixing.sampled(spark.createDataFrame(own, DOCS)).collect()}
    both = collections.Counter((got[i], i % 2) for i in got)
    assert sum(max(both[t, 0], both[t, 1]) for t in {*got.values()}) > 190
    rows = docs(spark).collect()
    vec = {}
    for r in rows:
        h = [zlib.crc32(w.encode()) % mixing.DIMS for w in re.split(r"[\x20\x09-\x0D]+", (r.text or "").translate({c: c + 32 for c in range(65, 91)})) if len(w) >= mixing.LONG]
        if h:
            vec[r.doc_id] = np.bincount(h, minlength=mixing.DIMS) / len(h)
    mean = {g: np.mean([vec[r.doc_id] for r in rows if r.lang == g and r.doc_id in vec], axis=0) for g in {r.lang for r in rows}}
    x = np.array([vec[r.doc_id] - mean[r.lang] for r in rows if r.doc_id in vec])
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    c = np.eye(mixing.DIMS)[: mixing.TOPICS]
    for _ in range(mixing.MOVES):
        at = (x @ c.T).argmax(axis=1)
        for k in set(at.tolist()):
            m = x[at == k].mean(axis=0)
            c[k] = np.round(m / np.linalg.norm(m), 6)
    want = dict(zip([r.doc_id for r in rows if r.doc_id in vec], (x @ c.T).argmax(axis=1), strict=True))
    topics = {r.doc_id: r.topic for r in mixing.sampled(docs(spark)).collect()}
    assert sum(topics[d] != f"topic {k + 1}" for d, k in want.items()) <= 2 and all(topics[r.doc_id] == "none" for r in rows if r.doc_id not in vec)
    assert min(collections.Counter(topics.values())[f"topic {k + 1}"] for k in range(mixing.TOPICS)) > 20


def test_marginals_that_contradict_are_told(spark):
    own = spark.createDataFrame([(1, "a b c", "en", "x", 0), (2, "a b c", "fr", "y", 0)], DOCS)
    targets = {"source": spark.createDataFrame([("x", 0.9), ("y", 0.1)], "value string, share double"), "lang": spark.createDataFrame([("en", 0.1), ("fr", 0.9)], "value string, share double")}
    assert not any(r.raked for r in mixing.sampled(own, targets=targets).collect())
    assert all(r.raked for r in mixing.sampled(own).collect())
    # the draw is the one that the hash of the id gives
    got = mixing.sampled(docs(spark)).collect()
    for r in got:
        h = xxhash.xxh64_intdigest(r.doc_id.to_bytes(8, "little", signed=True), xxhash.xxh64_intdigest(mixing.SEED.to_bytes(4, "little"), 42))
        assert r.kept == ((h >> 11) / (1 << 53) < r.probability)


def test_mixing_edges(spark):
    got = {(r.doc_id): r for r in mixing.sampled(hard(spark, repeat=False)).collect()}
    assert len(got) == len(HARD) and got[0].n_tokens == 0 and got[5].n_tokens == 3 and got[0].lang == "?"
    assert mixing.sampled(hard(spark).where("false")).count() == 0
    target = {"lang": spark.createDataFrame([("en", 3.0), ("xx", 5.0)], "value string, share double")}
    only = mixing.sampled(hard(spark, repeat=False), targets=target, budget=1.0).collect()
    assert all(not r.kept for r in only if r.lang == "?" and r.n_tokens) and any(r.kept for r in only if r.lang == "en")
    kept = mixing.keep_sampled(docs(spark))
    want = {r.doc_id for r in mixing.sampled(docs(spark)).where("kept").collect()}
    assert kept.columns == docs(spark).columns and {r.doc_id for r in kept.collect()} == want
    assert 0.6 < len(want) / 1000 < 1


# 3

BASE = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def accepted(kind, match):
    d = re.sub("[^0-9]", "", match)
    if kind == "ip":
        return all(int(x) <= 255 for x in match.split("."))
    if kind == "card":
        return 12 <= len(d) <= 19 and sum(x if i % 2 == 0 else x * 2 - 9 * (x > 4) for i, x in enumerate(map(int, reversed(d)))) % 10 == 0
    return kind == "email" or 9 <= len(d) <= 15


def test_personal_data(spark):
    for df in (docs(spark), hard(spark, repeat=False)):
        got = {r.doc_id: r for r in pii.digest(pii.find(df)).collect()}
        for r in df.collect():
            want = sorted((m.start(), i, m.end(), k) for i, (k, p) in enumerate(BASE.items()) for m in re.finditer(p, r.text or "") if accepted(k, m[0]))
            names = [f"{k}:{a}:{b}" for a, _, b, k in want]
            g = got[r.doc_id]
            assert g.base_sha256 == hashlib.sha256(",".join(names).encode()).hexdigest(), r.doc_id
            assert [s for s in g.spans.split(",") if s and not s.startswith("term")] == names
            assert [g[f"n_{k}"] for k in BASE] == [sum(w[3] == k for w in want) for k in BASE]
    assert pii.digest(pii.find(hard(spark))).count() == len(HARD) + 4
    assert pii.find(hard(spark).where("false")).count() == 0


def test_terms_that_tell_are_found_and_taken_out(spark):
    rng = random.Random(1)
    common = [f"{rng.choice('bcdfgh')}{rng.choice('aeiou')}{rng.choice('lmnr')}" for _ in range(60)]
    own = [(i, f"{' '.join(rng.choices(common, k=8))} zorblax write zed@x.org or {' '.join(rng.choices(common, k=8))}", "en", "s", 0) for i in range(5)]
    own += [(10 + i, f"{' '.join(rng.choices(common, k=20))} or write", "en", "s", 0) for i in range(200)]
    df = spark.createDataFrame(own, DOCS)
    got = {r.doc_id: r for r in pii.digest(pii.find(df)).collect()}
    text = {r.doc_id: r.text for r in df.collect()}
    terms = {text[d][int(s.split(":")[1]) : int(s.split(":")[2])] for d, r in got.items() for s in r.spans.split(",") if s.startswith("term")}
    assert terms == {"zorblax"} and all("term" not in got[d].spans for d in got if d >= 10)
    clean = pii.sanitised(df).where("doc_id < 5").collect()
    assert all("zorblax" not in r.text and "zed@" not in r.text and "<email>" in r.text for r in clean) and len(clean) == 5


def test_terms_tell_of_values_that_stand_in_one_document(spark):
    """One address in one document; the names stand far from it, one in another document too, one right before it."""
    rng = random.Random(7)
    common = [f"{rng.choice('bcdfgh')}{rng.choice('aeiou')}{rng.choice('lmnr')}" for _ in range(60)]
    fill = lambda k: " ".join(rng.choices(common, k=k))
    own = [(0, f"Zorblax {fill(60)} garcíqa@zorb.org {fill(60)} zorblax, QUIMBY ZORBLAXIAN", "en", "s", 0), (1, f"{fill(20)} quimby {fill(5)} zorblaxia Quimby", "en", "s", 0)]
    own += [(10 + i, fill(30), "en", "s", 0) for i in range(400)]
    df = spark.createDataFrame(own, DOCS)
    text = {r.doc_id: r.text for r in df.collect()}
    got = {r.doc_id: [tuple(map(int, s.split(":")[1:])) for s in r.spans.split(",") if s.startswith("term")] for r in pii.digest(pii.find(df)).collect()}
    words = {d: [text[d][a:b] for a, b in v] for d, v in got.items() if v}
    assert words == {0: ["Zorblax", "garcí", "zorblax", "QUIMBY", "ZORBLAXIAN"], 1: ["quimby", "Quimby"]}
    clean = {r.doc_id: r.text for r in pii.sanitised(df).collect()}
    assert all(x not in clean[0].lower() for x in ("zorb", "quimby", "garc", "@")) and "quimby" not in clean[1].lower() and "zorblaxia" in clean[1]


def xxh(seed, term):
    """Spark's hash of an int and a string, signed."""
    h = xxhash.xxh64_intdigest(term.encode(), xxhash.xxh64_intdigest(seed.to_bytes(4, "little"), 42))
    return h - (1 << 64) if h >> 63 else h


def told_terms(own):
    """Disclosing terms by the estimate in plain Python, from (id, text) rows."""
    found = [sorted((m.start(), m[0], k) for k, p in BASE.items() for m in re.finditer(p, t) if accepted(k, m[0])) for _, t in own]
    sets = [{w for w in re.findall(r"[^\W\d_]+", re.sub(BASE["email"], " ", t).translate({c: c + 32 for c in range(65, 91)})) if len(w) >= 3} for _, t in own]
    n_t = collections.Counter(w for s in sets for w in s)
    alike = collections.Counter(int(math.log2(n)) for n in n_t.values())
    sightings, held, n_e = collections.defaultdict(list), collections.Counter(), collections.Counter()
    for d, spans in enumerate(found):
        here = collections.defaultdict(set)
        for at, match, kind in spans:
            number = re.sub("[^0-9]", "", match)
            value = match.translate({c: c + 32 for c in range(65, 91)}) if kind == "email" else match if kind == "ip" else number
            wide = value.split("@")[-1] if kind == "email" else ".".join(value.split(".")[:2]) if kind == "ip" else number[:6]
            for e in ((kind, value), ("wide", kind, wide)):
                here[e].add(own[d][1][max(0, at - pii.SETTING) : at])
        for e, settings in here.items():
            n_e[e] += 1
            held[e] += len(sets[d])
            sketch = [min(xxh(i, w) for w in sets[d]) if sets[d] else None for i in range(pii.SKETCHES)]
            sightings[e].append((d, [min(settings), *sketch]))
    total, rows, out = sum(n_t.values()), len(own), set()
    for e, seen in sightings.items():
        if n_e[e] == rows:
            continue
        for w in {w for d, _ in seen for w in sets[d]}:
            both = [s for d, s in seen if w in sets[d]]
            k, n = min(len({x[j] for x in both}) for j in range(1 + pii.SKETCHES)), len(both)
            pmi = math.log2(rows * n / ((n_t[w] + pii.SMOOTH) * (n_e[e] + pii.SMOOTH)))
            chance = k * (math.log2(n_t[w] * held[e] / (total * k)) + math.log2(math.e)) + math.log2(alike[int(math.log2(n_t[w]))]) + math.log2(len(n_e))
            if pmi >= math.log2(rows / (n_e[e] + pii.SMOOTH)) - pii.LEFT and chance <= -pii.MARGIN:
                out.add(w)
    return out


def test_terms_equal_a_plain_estimate_and_planted_names_are_found(spark):
    """Names planted beside values in eight documents each, among the given documents: found all, with nothing else marked; the tables alone give none."""
    rng = random.Random(11)
    own = [[r.doc_id, (r.text or "")[:3000]] for r in docs(spark).orderBy("doc_id").collect()]
    assert told_terms(own) == set()
    names = {"".join(rng.choices("bcdfghklmnprstvw", k=9)): f"+1 (5{i}5) 555-01{i:02d}" for i in range(10, 22)}
    for name, number in names.items():
        for k in rng.sample(range(len(own)), 8):
            line = own[k][1].split(" ")
            line.insert(rng.randrange(len(line)), name.title())
            own[k][1] = " ".join(line) + f" {rng.choice(['call', 'ring', 'dial'])} {rng.random():.3f} {number} now"
    got = pii.find(spark.createDataFrame([(*r, None, None, None) for r in own], DOCS)).collect()
    text = dict(own)
    marked = {text[r.id][s.start : s.end].lower() for r in got for s in r.found if s.nth == 4}
    assert marked == told_terms(own) == set(names)


# 4


def test_urls(spark, duck):
    got = queries.QUERIES["op4_url_filter"](spark, SF).toPandas()
    assert rows(got) == rows(duck.execute(queries.ORACLE_SQL["op4_url_filter"]).df())
    odd = [None, "", "example.com/en/", "http://", "http://EXAMPLE.com/en/x", "http://a.www.example.com/en/", "http://badexample.com/en/", "https://x.net/es", "https://x.net/es/", "ftp://net/fr/#a", "http://x.net?/es/", "http://casino.org/net/es/", "http://x.org#/a.example.com/en/", "http://com", "http://com/", "x://" + "a" * 50_000 + ".net/es/", "http://é.com/ü"]
    df = spark.createDataFrame([(i, u, None) for i, u in enumerate(odd)] + [(4, odd[4], None)], "page_id long, url string, rule string")
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in urls.judge(df).collect()}
    assert urls.judge(df).count() == len(odd) + 1 and urls.judge(df.where("false")).count() == 0
    assert [got[i][2] for i in range(len(odd))] == [None, None, None, None, "example.com/en/", "www.example.com/en/", "com/", None, "net/es/", "net/fr/", None, None, None, None, "com/", "net/es/", "com/"]
    assert got[4][:2] == ("example.com", "/en/x") and got[11][3] == "block" and got[0] == ("", "", None, "allow") and got[3][3] == "allow"


def test_globs_against_sets_of_places():
    rng = random.Random(2)
    globs = ["".join(rng.choices("ab*?", k=rng.randint(1, 30))) for _ in range(40)]
    texts = ["".join(rng.choices("ab", k=rng.randint(0, 40))).encode() for _ in range(200)]
    got = urls.ShiftAnd(globs).run(texts)

    def fits(g, t):
        able = {0}
        for c in g:
            able = set(range(min(able), len(t) + 1)) if c == "*" and able else {i + 1 for i in able if i < len(t) and c in ("?", t[i])}
        return len(t) in able

    assert got.tolist() == [[fits(g, t.decode()) for g in globs] for t in texts]


# 5


def test_shards(spark):
    for df, n in ((docs(spark), 1000), (hard(spark), len(HARD) + 4)):
        got = shard.digest(shard.shard(df, 24)).toPandas()
        assert len(got) == n and set(got.law) == {"bytes"} and got.grown_shard.isna().all()
        for _, s in got.groupby("shard"):
            assert sorted(s.slot) == list(range(len(s)))
    whole = shard.digest(shard.shard(docs(spark), 24)).toPandas()
    sizes = whole.groupby("shard")["size"].sum()
    assert len(sizes) == 24 and sizes.max() - sizes.min() < 0.01 * sizes.mean()
    text = {r.doc_id: r.text for r in docs(spark).collect()}
    sizes, crcs = whole["size"].tolist(), whole.text_crc32.tolist()
    assert sizes == [len(text[d].encode()) + 8 for d in whole.doc_id] and crcs == [zlib.crc32(text[d].encode()) for d in whole.doc_id]
    assert shard.shard(docs(spark).where("false"), 24).count() == 0


def test_maps_are_versioned_and_edited(spark, tmp_path):
    rng = random.Random(4)
    sizes = [rng.randint(1, 1000) for _ in range(512)]
    first = shard.deal(sizes, [1] * 512, 7)
    first.save(spark, str(tmp_path))
    assert shard.load(spark, str(tmp_path), 1) == first
    grown = shard.grow(first)
    moved = [i for i in range(512) if grown.shard[i] != first.shard[i]]
    assert moved and all(grown.shard[i] == 7 for i in moved) and grown.version == 2
    assert max(grown.sizes()) - min(grown.sizes()) < 0.1 * sum(sizes) / 8
    heavier = shard.measured(first, [s * (9 if first.shard[i] == 0 else 1) for i, s in enumerate(sizes)], [1] * 512)
    again = shard.rebalance(heavier)
    assert max(again.sizes()) - min(again.sizes()) < 0.1 * sum(heavier.bytes) / 7
    assert sum(a != b for a, b in zip(again.shard, first.shard, strict=True)) < 200


def test_the_stored_map_is_read_back_and_edited(spark, tmp_path):
    """Each call stores a version; the next one moves only the slots that its map moves, and a larger number of shards takes slots into the new one only."""
    store = f"file://{tmp_path}/map"
    of = lambda df, n: shard.digest(shard.shard(df, n, store=store)).toPandas().set_index("doc_id")
    first = of(docs(spark), 6)
    heavier = docs(spark).withColumn("text", F.when(F.col("doc_id") % 3 == 0, F.concat("text", F.repeat(F.lit("x"), 5000))).otherwise(F.col("text")))
    second = of(heavier, 6)
    third = of(heavier, 7)
    assert shard.versions(spark, store) == [1, 2, 3] and set(first.version) == {1} and set(second.version) == {2} and set(third.version) == {3}
    one, two, three = (shard.load(spark, store, v) for v in (1, 2, 3))
    assert two.n_shards == 6 and three.n_shards == 7 and len(one.shard) == shard.SLOTS
    same = first.join(second, rsuffix="_2")
    same = same[same.virtual_slot == same.virtual_slot_2]
    moved = {i for i in range(shard.SLOTS) if one.shard[i] != two.shard[i]}
    assert ((same["shard"] != same.shard_2) == same.virtual_slot.isin(moved)).all() and len(moved) < shard.SLOTS // 4
    sizes = second.groupby("shard")["size"].sum()
    assert sizes.max() - sizes.min() < 0.1 * sizes.mean()
    grown = second.join(third, rsuffix="_3")
    assert (grown["shard"] != grown.shard_3).sum() > 0 and (grown.shard_3 == 6).sum() > 0
    with pytest.raises(ValueError):
        shard.shard(heavier, 5, store=store)


# 6


def removed(own):
    """n_words, n_removed and hash by looking up every window."""
    first, out = {}, {}
    own = [(d, words(t)) for d, t in own]
    for d, w in own:
        if d is not None:
            for i in range(len(w) - 49):
                k = tuple(w[i : i + 50])
                first[k] = min(first.get(k, d), d)
    for d, w in own:
        cut = [False] * len(w)
        if d is not None:
            for i in range(len(w) - 49):
                if first[tuple(w[i : i + 50])] < d:
                    cut[i : i + 50] = [True] * 50
        out.setdefault(d, []).append((len(w), sum(cut), hashlib.sha256(b" ".join(x for x, c in zip(w, cut, strict=True) if not c)).hexdigest()))
    return {d: sorted(v) for d, v in out.items()}


@pytest.mark.parametrize("bucket,bits", [(windows.BUCKET, windows.FIELD), (1, 1 << 10)])
def test_substrings(spark, bucket, bits):
    for df in (docs(spark), hard(spark)):
        got = collections.defaultdict(list)
        for r in windows.cleaned(df.withColumns({"key": F.lit("x"), "doc": F.lit("y"), "runs": F.lit(1)}), bucket=bucket, bits=bits).collect():
            got[r.doc_id].append((r.n_words, r.n_removed, r.kept_sha256))
        assert {d: sorted(v) for d, v in got.items()} == removed([(r.doc_id, r.text) for r in df.collect()])
    assert windows.cleaned(hard(spark).where("false")).count() == 0


def test_texts_of_one_word_travel_in_short_strings(spark):
    keys, start, end = windows.runs(np.full(5000, 7, np.uint64), 50, 12)
    assert len(set(keys.tolist())) == 1 and start[0] == 0 and end[-1] == 4951 and (start[1:] == end[:-1]).all() and (end - start).max() == windows.PIECE
    own = [(i, "again " * (400 + i % 3), "en", "s", 0) for i in range(300)]
    df = spark.createDataFrame(own, DOCS)
    got = {r.doc_id: (r.n_words, r.n_removed) for r in windows.cleaned(df).collect()}
    assert got[0] == (400, 0) and all(got[i] == (400 + i % 3, 400 + i % 3) for i in range(1, 300))


def test_long_benchmarks_are_built_once_in_a_worker():
    a = decontaminate.built("x", [("1", PASSAGE)], 13)
    assert decontaminate.built("x", [("1", PASSAGE)], 13) is a and decontaminate.built("y", [("1", PASSAGE)], 13) is not a and len(decontaminate.BUILT) == 1


# 7


def test_language_model(spark):
    df = docs(spark)
    own = {r.doc_id: [*(r.text or "").encode().translate(LOWER).split(), None] for r in df.collect()}
    held = {d: zlib.crc32(str(d).encode()) % 5 == 1 for d in own}
    c = collections.Counter(x for d, w in own.items() if not held[d] for x in w)
    n, v = sum(c.values()), len(c)
    got = {r.doc_id: r for r in classlm.language_model(df).collect()}
    for d, w in own.items():
        r = got[d]
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (held[d], len(w), sum(c[x] > 0 for x in w), n)
        assert math.isclose(r.base_score, sum(math.log10((c[x] + 0.5) / (n + 0.5 * (v + 1))) for x in w), rel_tol=1e-9)
    of = lambda f: sum(f(got[d]) for d in own if held[d])
    assert of(lambda r: r.score) > of(lambda r: r.base_score)


def test_language_model_edges(spark):
    got = classlm.language_model(hard(spark)).collect()
    assert len(got) == len(HARD) + 4 and all(r.n_tokens == 1 for r in got if r.doc_id in (0, 1, 2)) and all(math.isfinite(r.score) for r in got)
    assert classlm.language_model(hard(spark).where("false")).count() == 0
    held = hard(spark).where("crc32(cast(doc_id as string)) % 5 = 1")
    assert all(r.n_known == 0 and r.train_tokens == 0 for r in classlm.language_model(held).collect())


def test_classes_of_words_that_behave_alike():
    """Two kinds of words that only follow each other are told apart by exchange."""
    pairs = np.zeros((9, 9))
    for i in range(4):
        for j in range(4, 8):
            pairs[i, j] += 5 + i
            pairs[j, i] += 5 + j
    cls = classlm.exchange(pairs, 8, 2)
    assert len({*cls[:4]}) == 1 and len({*cls[4:8]}) == 1 and cls[0] != cls[4]


def plain_model(own, head, classes, known):
    """Log10 probabilities of (id, words) by dictionaries and loops; the head's exchange is the operator's, which has tests of its own."""
    train = [w for d, w in own if zlib.crc32(str(d).encode()) % 5 != 1]
    n = collections.Counter(x for w in train for x in w)
    classes = max(classes, round(len(n) ** (1 / 3)))
    ranked = sorted((w for w in n if len(w) <= classlm.LONGEST), key=lambda w: (-n[w], w))[:known]
    top = {w: i for i, w in enumerate(ranked[:head])}
    pairs = np.zeros((len(top) + 2, len(top) + 2))
    for w in train:
        line = [len(top) + 1, *(top.get(x, len(top)) for x in w), len(top) + 1]
        for x, y in zip(line, line[1:], strict=False):
            pairs[x, y] += 1
    cls = dict(zip(ranked, classlm.exchange(pairs, len(top), classes)[: len(top)].tolist(), strict=False))
    f = lambda x: x * math.log(max(x, 1.0))

    def place(words):
        """Where each of ``words`` goes, with the classes as they are."""
        of = lambda x: classes + 1 if x is None else cls.get(x, classes)
        grid, around = collections.Counter(), collections.defaultdict(collections.Counter)
        for w in train:
            line = [None, *w, None]
            for x, y in zip(line, line[1:], strict=False):
                grid[of(x), of(y)] += 1
                around[x][1, of(y)] += 1
                around[y][0, of(x)] += 1
        rows, cols, new = collections.Counter(), collections.Counter(), {}
        for (x, y), k in grid.items():
            rows[x] += k
            cols[y] += k
        for x in words:
            gain = []
            for c in range(classes):
                mine = n[x] if cls.get(x) == c else 0
                total = 0.0
                for (after, o), k in around[x].items():
                    bare = grid[(c, o) if after else (o, c)] - (k if mine else 0)
                    total += f(bare + k) - f(bare)
                gain.append(total - sum(f(t[c] - mine + n[x]) - f(t[c] - mine) for t in (rows, cols)))
            most, wide = max(gain), max(1.0, *(abs(g) for g in gain))
            new[x] = next(c for c, g in enumerate(gain) if g >= most - 1e-9 * wide)
        cls.update(new)

    for _ in range(classlm.TAIL_ROUNDS):
        place(ranked[head:])
    place([w for w in n if w not in cls])
    kinds = collections.Counter(cls.values())
    for x in [w for w, c in list(cls.items()) if w not in n]:
        del cls[x]
    of = lambda x: classes if x is None else cls.get(x, classes + 1)
    grid = np.zeros((classes + 1, classes + 1))
    for w in train:
        for x, y in zip([None, *w], [*w, None], strict=True):
            grid[of(x), of(y)] += 1
    share = (grid.sum(axis=0) + classlm.ADD) / (grid.sum() + classlm.ADD * (classes + 1))
    to = lambda a, b: share[b] if a > classes else (grid[a, b] + classlm.BACK * share[b]) / (grid[a].sum() + classlm.BACK)
    word = lambda c, k: (k + classlm.ADD) / (grid[:, c].sum() + classlm.ADD * (kinds[c] + 1))
    out = {}
    for d, w in own:
        p = 0.0
        for x, y in zip([None, *w], [*w, None], strict=True):
            if of(y) > classes:
                p += math.log10(sum(to(of(x), c) * word(c, 0) for c in range(classes)))
            else:
                p += math.log10(to(of(x), of(y)) * (1 if y is None else word(of(y), n[y])))
        out[d] = p
    return out, cls


@pytest.mark.parametrize("head,classes,known", [(40, 6, 400), (0, 5, 50)])
def test_scores_equal_a_plain_model(spark, head, classes, known):
    df = docs(spark, SF)
    own = [(r.doc_id, (r.text or "").encode().translate(LOWER).split()) for r in df.collect()]
    want, cls = plain_model(own, head, classes, known)
    got = classlm.language_model(df, head=head, classes=classes, known=known).collect()
    assert all(math.isclose(r.score, want[r.doc_id], rel_tol=1e-9) for r in got) and len(got) == len(want)
    assert len(cls) == len({x for d, w in own if zlib.crc32(str(d).encode()) % 5 != 1 for x in w}) and len(set(cls.values())) > 1


def test_all_words_have_a_learned_class_and_their_number_follows_the_corpus(spark):
    own = docs(spark).select(F.col("doc_id").alias("id"), "text", classlm.held_out("doc_id").alias("held_out"))
    m = classlm.fit(own, classes=8, known=2000)
    assert m.classes == round((m.n_distinct - 1) ** (1 / 3)) and m.rare.count() + len(m.cls) == m.n_distinct - 1
    assert (m.cls < m.classes).all() and m.rare.where(f"cls < 0 or cls >= {m.classes}").count() == 0
    texts = classlm.as_classes(m)
    transition, below = classlm.probabilities(classlm.class_pairs(texts, m.classes), m.kinds)
    assert np.allclose((10 ** transition[:, :-1]).sum(axis=1), 1)
    counts = classlm.word_counts(own).toPandas().set_index("word").n
    cls = {w: m.cls[i] for w, i in m.coding.numbers.items()} | {bytes(r.word): r.cls for r in m.rare.collect()}
    for c in range(m.classes):  # the class's words, and one unseen
        assert math.isclose(sum(counts[w] + classlm.ADD for w in cls if cls[w] == c) + classlm.ADD, 10 ** below[c], rel_tol=1e-9)


# 8

PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{{x}}</style><script>var a = "<p>no</p>";</script></head><body><header><h1>Site</h1></header><nav><ul><li><a href=/>Home</a></li></ul></nav>
<div class="cookie-notice">We use cookies.</div><div id="sidebar"><p>Side, text. More of it, and more.</p></div>{article}<div class="comments"><p>First! I like this article, really.</p></div><form><label>Mail</label></form><footer>&copy; 2024</footer></body></html>"""
PARTS = ["Title &amp; more", "One, two; <b>three</b> four.\n  Five six seven eight, nine ten eleven twelve.", 'A "quoted" part with <a href="/x">a link</a>, and then, some &lt;more&gt; words of text.', "Last one, a third paragraph of the article, ends."]


@pytest.mark.parametrize("tag", ["article", "main", "section", "div"])
def test_main_text(tag):
    body = f"<{tag}><h1>{PARTS[0]}</h1>" + "".join(f"<p>{p}</p>" for p in PARTS[1:]) + f"</{tag}>"
    want = [re.sub(r"\s+", " ", html.unescape(re.sub(r"<[^>]+>", "", p))).strip() for p in PARTS]
    got = mainhtml.extract(PAGE.format(article=body)).split("\n")
    assert got == want if tag in ("article", "main") else got == want or got == want[1:]


@pytest.mark.parametrize("name,gone", [("comments", True), ("post-comments-list", True), ("reader_comment", True), ("ad", True), ("ad-slot", True), ("download", False), ("headline", False), ("no-sidebar", False), ("lead", False), ("site-footer", True)])
def test_names_of_parts_beside_the_article(name, gone):
    page = f'<body><article><p>First part, with some text.</p><div class="{name}"><p>Inner part, with some text.</p></div></article></body>'
    assert ("Inner" not in mainhtml.extract(page)) is gone


@pytest.mark.parametrize("tag", ["article", "main", "section", "div"])
def test_ratios_decide_with_and_without_a_container(tag):
    """Texts above and below a container stay, and so does a list in it; without a container the list's ratio rejects it. Links alone never are text."""
    more = "Above the rest, an introduction of some length; it says, in brief, what the article is about."
    items, links = "".join(f"<li>Item {i}</li>" for i in range(8)), "".join(f"<li><a href=/{i}>Link {i}</a></li>" for i in range(8))
    body = f"<div><h2>Before</h2><section><p>{more}</p></section></div><{tag}><header><h1>{PARTS[0]}</h1></header>" + "".join(f"<p>{p}</p>" for p in PARTS[1:]) + f"<h2>Tools</h2><ul>{items}</ul><ol>{links}</ol></{tag}><section><p>{more}</p></section>"
    want = [re.sub(r"\s+", " ", html.unescape(re.sub(r"<[^>]+>", "", p))).strip() for p in PARTS]
    got = mainhtml.extract(PAGE.format(article=body)).split("\n")
    inner = [*want, "Tools", *(f"Item {i}" for i in range(8))] if tag in ("article", "main") else want[1:]
    assert got == ["Before", more, *inner, more]
    plain = f"<{tag}><h1>{PARTS[0]}</h1>" + "".join(f"<p>{p}</p>" for p in PARTS[1:]) + f"</{tag}>"
    assert mainhtml.extract(PAGE.format(article=plain)).split("\n") == want


class Plain(html.parser.HTMLParser):
    """(path, text, characters in links) of each block, for pages of the given tables' tags."""

    def __init__(self, page):
        super().__init__()
        self.stack, self.out, self.new = [], [], True
        self.feed(page)

    def handle_starttag(self, tag, attrs):
        if tag in ("meta", "br"):
            self.handle_data(" " if tag == "br" else "")
            return
        if tag == "p" and "p" in self.stack:
            self.handle_endtag("p")
        self.stack.append(tag)
        self.new |= tag not in ("a", "b")

    def handle_endtag(self, tag):
        if tag in self.stack:
            while self.stack.pop() != tag:
                pass
        self.new |= tag not in ("a", "b")

    def handle_data(self, text):
        if {"script", "style", "title"} & {*self.stack} or self.new and not text.strip():
            return
        if self.new:
            self.out.append([tuple(t for t in self.stack if t not in ("a", "b")), "", 0])
            self.new = False
        self.out[-1][1] += text
        self.out[-1][2] += len(text.strip()) * ("a" in self.stack)


def by_ratios(page, names):
    rows = [(p, " ".join(t.split()), k) for p, t, k in Plain(page).out]
    by = collections.defaultdict(list)
    for p, t, k in rows:
        by[p].append((max(0, len(t) - k), sum(c in mainhtml.MARKS for c in t)))
    mean = lambda x: sum(x) / len(x)
    each = [[mean([x[j] for x in by[p]]) + j for p, _, _ in rows] for j in (0, 1)]
    middle = [[max(x[i], sorted([x[max(i - 1, 0)], x[i], x[min(i + 1, len(x) - 1)]])[1]) for i in range(len(x))] for x in each]
    fused = [a * b for a, b in zip(*middle, strict=True)]
    least = mainhtml.THRESHOLD * mean(fused)
    good = {}
    for p in by:
        own = mean([f for f, r in zip(fused, rows, strict=True) if r[0] == p])
        said = (mainhtml.RAISE if "article" in p else mainhtml.BESIDE if {"nav", "footer"} & {*p} or p[-1] == "div" else 1) if names else 1
        good[p] = own * said >= least and mean([x[0] for x in by[p]]) > 0 and own > 0
    heads = [next((r[0] for r in rows[i:] if r[0][-1] != "h1" and r[0][: len(p) - 1] == p[:-1]), p) if p[-1] == "h1" else p for i, (p, _, _) in enumerate(rows)]
    return "\n".join(t for (_, t, _), p in zip(rows, heads, strict=True) if good[p])


def test_ratios_equal_a_plain_version_and_do_the_separating(spark):
    pages = [r.html for r in spark.read.parquet(f"{SF2}/pages.parquet").collect()]
    differs = 0
    for page in pages:
        page = page.replace("&copy;", "(c)").replace("&middot;", "-")
        assert mainhtml.extract(page, names=False) == by_ratios(page, False)
        assert mainhtml.extract(page) == by_ratios(page, True)
        links = re.findall(r"<a [^>]*>(.*?)</a>", page)
        alone = mainhtml.extract(page, names=False).split("\n")
        assert links and not {*links} & {*alone}
        differs += len(re.findall("<footer|class=.ad.", page)) + 1 > len({*alone} - {*mainhtml.extract(page).split("\n")})
    assert differs > 0.7 * len(pages)


@pytest.mark.parametrize("unit", ["<a ", "<div>a, b", "<div><h1>t</h1>", "<", '<a x="', "<title>", "<svg><p>x", "</p", "<p><b>x", "<!--", "&amp", "<li><ul>"])
def test_main_text_takes_time_in_proportion(unit):
    began = time.process_time()
    mainhtml.extract(unit * (500_000 // len(unit)))
    assert time.process_time() - began < 5


def test_parts_that_are_cut_off_or_not_closed():
    a, b = "One part, with some text in it.", "Another part, with more text."
    for odd in ("<svg/>", "<iframe src=x />", "<svg><path d=1>", "<select><option>x</select>", "<p title='it>", "<title>"):
        got = mainhtml.extract(f"<article><p>{a}</p><div>{odd}</div><p>{b}</p></article>")
        assert got == f"{a}\n{b}", odd
    assert mainhtml.extract(f"<article><p>{a}</p><p>{b}<p class='x") == f"{a}\n{b}"
    assert mainhtml.extract(f'<article><p data-x="a>b">{a} <span class="share">Share!</span></p></article>') == a


def test_main_text_of_all_pages(spark):
    for r in spark.read.parquet(f"{SF2}/pages.parquet").join(mainhtml.main_text(spark.read.parquet(f"{SF2}/pages.parquet")).select("page_id", "text", "n_chars"), "page_id").collect():
        inner = re.search(r"<article>(.*?)(</article>|\Z)", r.html, re.S)[1]
        want = [re.sub(r"\s+", " ", html.unescape(re.sub(r"<[^>]*>", "", b))).strip() for b in re.split(r"</?(?:p|h1)>", inner)]
        assert r.text == "\n".join(b for b in want if b) and r.n_chars == len(r.text)


def test_main_text_edges(spark):
    odd = [None, "", "plain words only, no markup", "<p>unclosed <b>bold, and more text", "<", "<p", "<!-- only -->", "<script>x", "<p>" * 5000 + "deep, text.", "&amp;&#233;&#x1F600;&bogus;", "<p>" + "long, text. " * 20_000]
    df = spark.createDataFrame([(i, "u", h, "x", 9) for i, h in enumerate(odd)] + [(2, "u", odd[2], "x", 9)], "page_id long, url string, html string, text string, n_chars long")
    got = {r.page_id: r.text for r in mainhtml.main_text(df).collect()}
    assert mainhtml.main_text(df).count() == len(odd) + 1 and mainhtml.main_text(df.where("false")).count() == 0
    assert [got[i] for i in (0, 1, 2, 3, 6, 7, 8)] == ["", "", odd[2], "unclosed bold, and more text", "", "", "deep, text."] and got[10] == ("long, text. " * 20_000).strip() and got[9].startswith("&é😀")


# 9


def contaminated(text, items):
    norm = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").encode().translate(LOWER).decode())
    w, hit, found = norm(text), set(), set()
    at = collections.defaultdict(list)
    for i, t in items:
        x = norm(t)
        for k in range(max(1, len(x) - 12) if x else 0):
            at[tuple(x[k : k + 13])].append(i)
    sizes = {len(k) for k in at}
    for n in sizes:
        for k in range(len(w) - n + 1):
            if own := at.get(tuple(w[k : k + n])):
                hit.update(range(k, k + n))
                found.update(map(str, own))
    return len(w), len(hit), len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest(), bool(hit) and 20 * len(hit) >= len(w)


@pytest.mark.parametrize("block", [decontaminate.BLOCK_BYTES, 2000])
def test_benchmark_passages(spark, block):
    bench = spark.read.parquet(f"{SF2}/benchmark.parquet")
    odd = spark.createDataFrame([(900, "one two"), (901, "one two"), (902, None), (903, "..."), (904, PASSAGE)], "item_id long, text string")
    for df, items in ((docs(spark), bench), (hard(spark, repeat=False), bench.select(F.col("item_id").cast("long").alias("item_id"), "text").unionByName(odd))):
        own = [(r.item_id, r.text) for r in items.collect()]
        got = {r.doc_id: (r.n_words, r.n_hit, r.n_items, r.items_sha256, r.contaminated) for r in decontaminate.digest(decontaminate.decontaminate(df, items, block_bytes=block)).collect()}
        assert got == {r.doc_id: contaminated(r.text, own) for r in df.collect()}


def test_spans_of_passages_are_places_in_the_text(spark):
    items = spark.createDataFrame([(1, PASSAGE)], "item_id long, text string")
    df = spark.createDataFrame([(1, f"Ünder … {PASSAGE.upper().replace(' ', ', ')}! after", 5)], "doc_id long, text string, n_words int")
    r = decontaminate.decontaminate(df, items).first()
    text = df.first().text
    assert [text[s.start : s.end] for s in r.spans] == [PASSAGE.upper().replace(" ", ", ")] and r.contaminated
    assert decontaminate.decontaminate(df, items.where("false")).first().n_hit == 0 and decontaminate.decontaminate(df.where("false"), items).count() == 0
    assert decontaminate.decontaminate(hard(spark), items).count() == len(HARD) + 4


# 10


def counts(text):
    w = (text or "").encode().split()
    seen, dup = set(), 0
    for line in (text or "").encode().split(b"\n"):
        dup += line in seen
        if line.split():
            seen.add(line)
    at = collections.defaultdict(list)
    for i in range(len(w) - 7):
        at[tuple(w[i : i + 8])].append(i)
    hit = {j for own in at.values() if len(own) > 1 for i in own for j in range(i, i + 8)}
    return len(w), sum(len(x.decode()) for x in w), sum(c in "#*$%&|<>" for c in text or ""), dup, len(hit), len(w) < 20 or 100 * len(hit) > 30 * len(w)


def test_quality_counts(spark):
    labels = spark.read.parquet(f"{SF2}/labels.parquet")
    for df in (docs(spark), hard(spark, repeat=False)):
        got = {r.doc_id: (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) for r in quality.judge(df, labels).collect()}
        assert got == {r.doc_id: counts(r.text) for r in df.collect()}
    assert quality.judge(hard(spark), labels).count() == len(HARD) + 4 and quality.judge(hard(spark).where("false"), labels).count() == 0
    assert quality.judge(hard(spark), labels.where("false")).where("kept = base_failed").count() == 0
    clash = hard(spark).withColumns({"kept": F.lit("x"), "llr": F.lit("y")})
    assert dict(quality.judge(clash, labels, carry=True).dtypes)["kept"] == "boolean"


def test_quality_keeps_good_and_rejects_bad(spark):
    labels = spark.read.parquet(f"{SF2}/labels.parquet")
    got = quality.judge(docs(spark), labels).join(labels, "doc_id").toPandas()
    good, bad = got[(got.quality == 1) & ~got.base_failed], got[got.quality == 0]
    assert good.kept.mean() > 0.99 and bad.kept.mean() < 0.05


# the pipeline


def test_pipeline(spark):
    """Each stage alone on what the one before kept, by the plain versions."""
    start = docs(spark).collect()
    now = docs(spark)
    kept = {r.doc_id: r for r in start}
    labels, bench = table(spark, SF2, "labels"), [(r.item_id, r.text) for r in table(spark, SF2, "benchmark").collect()]
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["quality", "near_duplicates", "decontamination", "mixing", "sharding"]
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, now, SF2)
        if name == "sharding":
            assert {r.doc_id for r in out.collect()} == set(kept) and out.select("shard").distinct().count() == 24
            break
        assert out.columns == docs(spark).columns
        got = out.collect()
        if name == "quality":
            want = {r.doc_id for r in quality.judge(now, labels).where("kept").collect()}
            assert all(not counts(kept[d].text)[5] for d in want)
        elif name == "near_duplicates":
            wide = np.array([[x % (1 << 64) for x in simhash.fingerprint((r.text or "").encode(), simhash.COPIES)] for r in kept.values()], np.uint64)
            link = np.bitwise_count(wide[:, None] ^ wide[None]).sum(axis=2) <= simhash.COPIES.radius
            root = linking.local(len(wide), *np.nonzero(link))
            ids = np.array(list(kept))
            want = {int(min(ids[root == k])) for k in set(root.tolist())}
        elif name == "decontamination":
            want = {d for d, r in kept.items() if not contaminated(r.text, bench)[4]}
        else:
            want = {r.doc_id for r in mixing.sampled(now).where("kept").collect()}
        assert {r.doc_id for r in got} == want and all(r == kept[r.doc_id] for r in got)
        kept = {d: kept[d] for d in want}
        now = spark.createDataFrame(got, docs(spark).schema)
    assert {r.doc_id for r in corpus_pipeline.run(spark, SF2).collect()} == set(kept)


def test_gains_of_looked_up_counts_are_the_formula():
    """Small counts are looked up, large ones computed, words without a class keep the grid as it is; the table is filled once."""
    import numpy as np
    from roadmend.llm import classlm

    r, classes, words = np.random.default_rng(3), 5, 12
    size, sizes = classes + 2, r.integers(1, 10, 12)
    at = np.repeat(np.arange(words), sizes)
    context = np.concatenate([r.choice(2 * size, k, replace=False) for k in sizes])
    n = r.choice([1.0, 2.0, 7.0, classlm.FEW, classlm.FEW + 1.0, 500.0], len(at))
    was, grid, told = r.integers(-1, classes + 1, words), r.integers(40_000, 90_000, (size, size)).astype(float), {}
    got = classlm.gains(at, context, n, words, was, grid, classes, told)
    assert set(told) == {k for k in n.tolist() if k <= classlm.FEW}
    f = lambda x: x * np.log(max(x, 1.0))
    for w in range(words):
        mine, total = np.flatnonzero(at == w), sum(n[i] for i in np.flatnonzero(at == w) if context[i] < size)
        for c in range(classes):
            want = 0.0
            for i in mine:
                now = grid[context[i], c] if context[i] < size else grid[c, context[i] - size]
                want += f(now) - f(now - n[i]) if was[w] == c else f(now + n[i]) - f(now)
            for x in (grid.sum(axis=1)[c], grid.sum(axis=0)[c]):
                gone = total if was[w] == c else 0.0
                want -= f(x - gone + total) - f(x - gone)
            assert abs(got[w, c] - want) < 1e-6
