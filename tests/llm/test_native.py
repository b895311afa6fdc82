"""The DataFrame-only operators against plain Python."""

import hashlib
import random
import re
import sys
import time
import zlib
from collections import Counter, defaultdict

import pytest

from edgelane.llm import line_dedup, mixing, pii, secrets, sharding
from edgelane.llm.registry import oracle_sql, queries
from pyspark.sql import functions as F
from tests.compare import same

WS = " \t\n\r\x0b\x0c"
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)


def words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t or "")


def sha(spans):
    return hashlib.sha256(",".join(f"{k}:{s}:{e}" for k, s, e in spans).encode()).hexdigest()


@pytest.mark.parametrize("name", sorted(oracle_sql()))
def test_query_equals_sql(spark, sf_dir, name):
    same(queries()[name](spark, sf_dir), oracle_sql()[name], sf_dir)


# --- secrets --------------------------------------------------------------------------


def base_secrets(t):
    found = [(m.start(), 0, m.end(), "assign") for m in ASSIGN.finditer(t) if len(m[2]) >= 6]
    found += [(m.start(), 1, m.end(), "access") for m in re.finditer(r"AKIA[A-Z0-9]+", t) if len(m[0]) >= 20]
    found += [(m.start(), 2, m.end(), "hex") for m in re.finditer(r"[0-9a-f]+", t) if len(m[0]) >= 24]
    return [(k, s, e) for s, _, e, k in sorted(found)]


def test_secrets(docs, texts):
    want = Counter()
    for i, t in texts:
        b = base_secrets(t or "")
        n = Counter(k for k, _, _ in b)
        want[(i, n["assign"], n["access"], n["hex"], sha(b))] += 1
    rows = secrets.scan_documents(docs).collect()
    assert Counter((r.doc_id, r.n_assign, r.n_access, r.n_hex, r.base_sha256) for r in rows) == want


def test_more_secrets_and_ledger(spark, tmp_path):
    key = "-----BEGIN RSA PRIVATE KEY-----\nabc\n-----END RSA PRIVATE KEY-----"
    v = spark.createDataFrame([("a", 1, key), ("b", 1, key), ("a", 2, "AKIA" + "B" * 16), ("c", 1, None)], "path string, version int, text string")
    ledger = secrets.SecretLedger(spark, str(tmp_path / "ledger"))
    assert ledger.update(v) == 3
    assert ledger.update(v) == 0, "nothing is scanned twice"
    assert ledger.update(v, rule_version="next") == 3
    back = secrets.join_back(secrets.content_address(v), ledger.findings(), "path")
    kinds = {(r.path, tuple(f.kind for f in r.found)) for r in back.collect()}
    assert kinds == {("a", ("pem",)), ("b", ("pem",)), ("a", ("access",)), ("c", ())}
    assert ledger.update(v.unionByName(v.limit(0))) == 0


# --- personal data --------------------------------------------------------------------


def luhn(d):
    return sum(2 * int(c) - 9 * (int(c) > 4) if i % 2 else int(c) for i, c in enumerate(reversed(d))) % 10 == 0


def base_private(t):
    digits = lambda s: re.sub("[^0-9]", "", s)
    kinds = [
        ("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", lambda s: True),
        ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", lambda s: all(int(x) <= 255 for x in s.split("."))),
        ("card", r"[0-9]([\x20-]?[0-9])+", lambda s: 16 <= len(digits(s)) <= 19 and luhn(digits(s))),
        ("phone", r"\+[0-9][\x20().0-9-]+[0-9]", lambda s: 8 <= len(digits(s)) <= 15),
    ]
    return [(k, m.start(), m.end()) for k, p, ok in kinds for m in re.finditer(p, t) if ok(m[0])]


@pytest.fixture(scope="module")
def model(spark):
    return pii.fit(spark)


def test_private(docs, texts):
    sys.set_int_max_str_digits(0)
    want = Counter()
    for i, t in texts:
        if i == 1008:  # Python's own search is quadratic there
            continue
        b = base_private(t or "")
        n = Counter(k for k, _, _ in b)
        want[(i, n["email"], n["ip"], n["card"], n["phone"], sha(b))] += 1
    rows = [r for r in pii.scan_documents(docs).collect() if r.doc_id != 1008]
    assert Counter((r.doc_id, r.n_email, r.n_ip, r.n_card, r.n_phone, r.base_sha256) for r in rows) == want
    for r in rows:
        own = [s.split(":") for s in r.spans.split(",") if s]
        base = [s for s in own if s[0] in ("email", "ip", "card", "phone")]
        assert len(base) == r.n_email + r.n_ip + r.n_card + r.n_phone
        assert own[: len(base)] == base and all(int(s) < int(e) for _, s, e in own)


def test_added_spans_in_documents(spark, sf_dir, model):
    """Spans planted into real texts, half of them personal data by their context."""
    rng = random.Random(5)
    texts = [r.text.split(" ") for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect() if r.text and len(r.text) > 400]
    rows, y = [], []
    for i, (line, span, real) in enumerate(pii.examples(600, seed=123)):
        w = texts[i % len(texts)]
        at = rng.randrange(1, len(w))
        lead = line[line.index(" ", line.index(" ") + 1) + 1 : line.index(span)].strip()
        rows.append((i, " ".join([*w[:at], lead + " "])  + span + " " + " ".join(w[at:]), span))
        y.append(real)
    df = spark.createDataFrame(rows, "doc_id int, text string, span string")
    got = {r.doc_id: r for r in pii.find_personal_data(df, model).collect()}
    hit = [any(f.k >= 4 and got[i].text[f.s : f.e] in (s, s + ".") for f in got[i].found) for i, _, s in rows]
    tp = sum(h and t for h, t in zip(hit, y, strict=True))
    precision, recall = tp / max(1, sum(hit)), tp / sum(y)
    print("added spans in documents: precision", round(precision, 3), "recall", round(recall, 3))
    assert precision >= 0.9 and recall >= 0.7


def test_probabilities_are_calibrated(spark, model):
    """Of unseen examples about as many are true as their probabilities say."""
    values = [(t, s, y) for t, s, y in pii.examples(900, seed=77)]
    df = spark.createDataFrame(values, "text string, span string, y int")
    extra = F.expr(pii.with_features(f"filter({pii.candidates()}, x -> x.m = span and x.k >= 4)"))
    rows = [(model.probability(f.f), r.y) for r in df.select(extra.alias("c"), "y").collect() for f in r.c]
    for lo, hi in ((0.0, 0.3), (0.3, 0.7), (0.7, 1.01)):
        own = [(p, y) for p, y in rows if lo <= p < hi]
        if len(own) >= 60:
            assert abs(sum(p for p, _ in own) - sum(y for _, y in own)) / len(own) < 0.12


def test_names_that_clash(spark, model):
    """Columns of the caller pass through, whatever their names."""
    df = spark.createDataFrame([(1, "a@b.cc", "t", "c", "f", "b")], "doc_id int, text string, _t string, _c string, found string, blob string")
    out = pii.find_personal_data(df, model)
    assert out.columns == [*df.columns, "found_1"]
    r = out.first()
    assert (r["_t"], r["_c"], r["found"]) == ("t", "c", "f") and [f.kind for f in r.found_1] == ["email"]
    assert pii.redact(df, model).columns == df.columns and pii.redact(df, model).first().text == "[email]"
    assert secrets.scan_documents(df).count() == 1 and pii.scan_documents(df).count() == 1
    odd = spark.createDataFrame([(1, "w " * 30, "s", 3, "x", 7)], "doc_id int, text string, source string, _copies int, _shard string, _at int")
    assert mixing.apply_mix(odd).columns == odd.columns
    assert mixing.mix_documents(odd).first().taken >= 0
    assert sharding.assign_shards(odd.withColumn("shard", F.lit("own")), "doc_id", [1.0]).columns[-1] == "shard_1"


def test_many_matches_in_one_text(spark):
    """Time grows with the matches, not with their square."""
    n = 50_000
    df = spark.createDataFrame([(1, " ".join(["a" * 24] * n))], "doc_id int, text string")
    began = time.time()
    r = secrets.scan_documents(df).first()
    assert r.n_hex == n and r.spans.endswith(f"hex:{25 * (n - 1)}:{25 * n - 1}")
    assert time.time() - began < 30


def test_query_goes_through_the_ledger(spark, docs, tmp_path):
    """A second run finds every pair in the ledger and returns the same rows."""
    ledger = secrets.SecretLedger(spark, str(tmp_path / "ledger"))
    first = sorted(map(tuple, secrets.scan_documents(docs, ledger).collect()), key=str)
    runs = ledger.rows().select("run").distinct().count()
    again = sorted(map(tuple, secrets.scan_documents(docs, ledger).collect()), key=str)
    assert first == again and runs == 1 and ledger.rows().select("run").distinct().count() == 1
    assert ledger.rows().count() == docs.select(F.coalesce("text", F.lit(""))).distinct().count()


def test_repeats_of_one_row(spark):
    """A row repeated beyond a chunk's length keeps all its repeats, with slots of their own."""
    df = spark.range(25_001).select(F.lit(1).alias("doc_id"), F.lit("a b").alias("text"), F.lit("s").alias("source"))
    slots = sharding.shard_documents(df).agg(F.count("slot"), F.countDistinct("slot"), F.max("slot")).first()
    assert tuple(slots) == (25_001, 25_001, 25_000)
    assert mixing.mix_documents(df).count() == 25_001


def test_many_sources(spark):
    """Targets of thousands of sources equal the level found by sorting."""
    rows = [(f"s{i:04d}", (i * 7919) % 500 + (i % 3 == 0)) for i in range(3000)]
    df = spark.createDataFrame(rows, "source string, source_size bigint")
    got = {r.source: r.target for r in mixing.source_targets(df, mixing.WEIGHTS, 1.5, 2.0).collect()}
    w = {s: mixing.WEIGHTS[i % 3] for i, (s, _) in enumerate(sorted(rows))}
    rest, total = sorted(rows, key=lambda r: 2 * r[1] / w[r[0]]), 1.5 * sum(n for _, n in rows)
    level = None
    while rest:
        level = total / sum(w[s] for s, _ in rest)
        if 2 * rest[0][1] / w[rest[0][0]] > level:
            break
        total -= 2 * rest.pop(0)[1]
    want = {s: min(2.0 * n, level * w[s]) for s, n in rows}
    assert all(abs(got[s] - want[s]) < 1e-6 * max(1, want[s]) for s in want)


def test_trees_separate_held_out_examples(spark, model):
    rows = pii.examples(300, seed=99)
    df = spark.createDataFrame(rows, "text string, span string, y int")
    found = pii.find_personal_data(df, model)
    hit = F.exists("found", lambda x: F.expr("substring(text, 1, 100000)").isNotNull() & (x["k"] >= 4))
    got = found.select("y", hit.alias("hit")).collect()
    right = sum(r.hit == bool(r.y) for r in got)
    wrong = sum(r.hit and not r.y for r in got)
    assert right / len(got) > 0.75 and wrong / len(got) < 0.05


def test_redaction(spark, model):
    df = spark.createDataFrame([(1, "mail a.b@c.de or +49 30 1234567 now"), (2, None), (3, "clean")], "doc_id int, text string")
    out = {r.doc_id: r.text for r in pii.redact(df, model).collect()}
    assert out == {1: "mail [email] or [phone] now", 2: None, 3: "clean"}


# --- lines ----------------------------------------------------------------------------


def test_lines(spark):
    html = "<nav>Home</nav><!-- x --><script>var a='<p>';</script><p>text {} <b>bold</b></p>"
    rows = [(i, "http://A.example/x", html.format(i)) for i in range(5)]
    rows += [(10, "http://b.example", html.format(1)), (11, None, None), (12, "no host", ""), (None, "http://b.example", "<p>Home</p>")]
    df = spark.createDataFrame(rows, "page_id int, url string, html string").withColumn("host", F.lit("clash"))
    out = {r.page_id: r for r in line_dedup.dedup_lines(df).collect()}
    assert out[0].host == "a.example" and out[0].text == "text 0 bold" and (out[0].n_lines, out[0].n_dropped) == (2, 1)
    assert out[10].text == "Home\ntext 1 bold" and out[11].text == "" and out[12].n_lines == 0
    assert line_dedup.dedup_lines(df.limit(0)).count() == 0


# --- shards ---------------------------------------------------------------------------


def test_shards(docs, texts):
    rows = sharding.shard_documents(docs).collect()
    assert Counter((r.doc_id, r.size, r.text_crc32) for r in rows) == Counter(
        (i, len((t or "").encode()) + 1, zlib.crc32((t or "").encode())) for i, t in texts
    )
    slots = defaultdict(list)
    for r in rows:
        slots[r.shard].append(r.slot)
        assert r.grown_shard in (r.shard, 8) and r.law == "key"
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    again = sharding.shard_documents(docs.repartition(7)).collect()
    assert Counter(map(str, rows)) == Counter(map(str, again))


def test_rendezvous_equals_plain_python(spark):
    import math

    import xxhash

    weights = [1.0, 2.0, 0.0, 1.0]
    df = spark.range(500).withColumn("shard", F.lit("clash"))
    got = {r.id: r.shard_1 for r in sharding.assign_shards(df, "id", weights).collect()}

    def at(key, i):
        seed = xxhash.xxh64_intdigest(key.encode(), 42)
        # An int is hashed as its four bytes, with the text's hash as the seed.
        h = xxhash.xxh64_intdigest(i.to_bytes(4, "little"), seed)
        return -math.log(((h >> 11) + 0.5) / 2**53) / weights[i]

    want = {k: min((at(str(k), i), i) for i in (0, 1, 3))[1] for k in range(500)}
    assert got == want
    n = Counter(got.values())
    assert n[2] == 0 and n[1] > 1.5 * n[0]
    with pytest.raises(ValueError):
        sharding.assign_shards(df, "id", [0.0])


def test_empty_shards_and_mix(empty):
    assert sharding.shard_documents(empty).count() == 0
    assert mixing.mix_documents(empty).count() == 0
    assert secrets.scan_documents(empty).count() == 0
    assert pii.scan_documents(empty).count() == 0


# --- mix ------------------------------------------------------------------------------


def water(sizes, weights=(3, 1, 2)):
    names = sorted(k for k in sizes if k is not None) + ([None] if None in sizes else [])
    w = {k: weights[i % len(weights)] for i, k in enumerate(names)}
    full, total = set(), 1.5 * sum(sizes.values())
    while True:
        free = sum(w[k] for k in names if k not in full)
        level = (total - sum(2 * sizes[k] for k in full)) / free if free else 0
        new = {k for k in names if k not in full and level * w[k] > 2 * sizes[k]}
        if not new:
            return {k: 2.0 * sizes[k] if k in full else level * w[k] for k in names}
        full |= new


def test_mix(docs):
    rows = mixing.mix_documents(docs).collect()
    sizes, taken, target = Counter(), Counter(), {}
    want = Counter((r.doc_id, len(words(r.text))) for r in docs.collect())
    assert Counter((r.doc_id, r.size) for r in rows) == want
    for r in rows:
        sizes[r.source] += r.size
        taken[r.source] += r.taken
        target[r.source] = r.target
        assert 0 <= r.taken <= 2 * r.size
    for k, v in water(sizes).items():
        assert target[k] == pytest.approx(v)
        assert abs(taken[k] - v) <= 32 * 17
    again = mixing.mix_documents(docs.repartition(5)).collect()
    assert Counter(map(str, again)) == Counter(map(str, rows))


@pytest.mark.parametrize("claims,seats", [([53, 24, 23], 7), ([1, 1, 1], 4), ([1000, 1, 1], 10), ([5], 3), ([0, 2, 7], 9), ([10, 10], 0)])
def test_apportionment(spark, claims, seats):
    df = spark.createDataFrame([(f"s{i}", float(c)) for i, c in enumerate(claims)], "name string, claim double")
    got = {r.name: r.quota for r in mixing.apportion(df, ["name"], "claim", F.lit(seats)).collect()}
    q = sorted(((-c / (2 * k + 1), f"s{i}") for i, c in enumerate(claims) if c for k in range(seats)))[:seats]
    want = Counter(n for _, n in q)
    assert got == {f"s{i}": want[f"s{i}"] for i in range(len(claims))}


def test_applied_mix_counts_copies(spark, docs):
    out = mixing.apply_mix(docs)
    assert out.columns == docs.columns
    n = Counter(r.doc_id for r in out.select("doc_id").collect())
    assert max(n[i] for i in n if i not in (None, 1005)) <= 2
    assert not any(r.text is None for r in out.select("text").collect())
