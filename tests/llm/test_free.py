"""The other operators against plain Python."""

import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
import xxhash

from edgelane.llm import decontamination as D
from edgelane.llm import near_copies, quality, simhash, toxicity, url_filter
from pyspark.sql import functions as F


def words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t or "")


# --- urls -----------------------------------------------------------------------------


def plain_rule(host, path, rules):
    fits = [r for r in rules if (r[1] == host or r[1] == "" or host.endswith("." + r[1])) and path.startswith(r[2])]
    best = max(fits, key=lambda r: (len(r[1]) + len(r[2]), len(r[1])), default=None)
    return best


def test_sweep_against_all_rules():
    rng = random.Random(3)
    labels = ["a", "ab", "b", "com", "c-d"]
    rules = {}
    for _ in range(60):
        h = ".".join(rng.choice(labels) for _ in range(rng.randint(1, 3)))
        p = "/" + "/".join(rng.choice(["x", "xy", "y"]) for _ in range(rng.randint(0, 2)))
        rules[h, p] = (rng.choice(["allow", "block"]), h, p)
    rules = list(rules.values())
    hosts = [".".join(rng.choice(labels) for _ in range(rng.randint(1, 4))) for _ in range(400)]
    paths = ["/" + "/".join(rng.choice(["x", "xy", "y", "z"]) for _ in range(rng.randint(0, 3))) for _ in hosts]
    prepared, depths = url_filter._prepared(rules)
    for h, p, got in zip(hosts, paths, url_filter.match(hosts, paths, prepared, depths), strict=True):
        want = plain_rule(h, p, rules)
        assert (got is None) == (want is None)
        assert got is None or url_filter._rank(got) == url_filter._rank(want)


@pytest.mark.parametrize("per_pass", [200_000, 2])
def test_urls(spark, per_pass):
    rows = [
        (1, "https://A.Example.com/en/712?x#y", "example.com/en/7", "allow"),
        (2, "http://x.com/en/", "com/en/", "block"),
        (3, "http://example.net/de/8", "example.net/de/8", "block"),
        (4, "http://notexample.net/de/8", "net/de/", "allow"),
        (5, None, None, "allow"),
        (6, "no scheme", None, "allow"),
        (None, "http://org/es/", "org/es/", "block"),
        (8, "http://com", None, "allow"),
        (9, "http://evil.com?/en/", None, "allow"),
    ]
    df = spark.createDataFrame([r[:2] for r in rows], "page_id int, url string").withColumn("host", F.lit("clash"))
    got = {r.page_id: (r.rule, r.verdict) for r in url_filter.filter_urls(df, per_pass=per_pass).collect()}
    assert got == {r[0]: r[2:] for r in rows}
    assert url_filter.filter_urls(df.limit(0)).count() == 0


# --- decontamination ------------------------------------------------------------------


@pytest.fixture(scope="module")
def index(spark, sf_dir):
    return next(D.indexes(spark.read.parquet(f"{sf_dir}/benchmark.parquet")))


def test_wand_retrieves_what_all_scores_do(texts, index):
    for _, t in texts:
        w = D.tokens((t or "").lower())[:20000]
        got = index.retrieve(w) if w else {}
        want = {}
        for s in range(0, max(1, len(w) - D.STRIDE), D.STRIDE):
            score = defaultdict(float)
            for term in {index.term[x] for x in w[s : s + D.PASSAGE] if x in index.term}:
                for p, x in zip(index.docs[term], index.weights[term], strict=True):
                    score[p] += x
            for p, x in score.items():
                if x >= D.MIN_SCORE:
                    want[index.pieces[p]] = max(want.get(index.pieces[p], 0), x)
        assert set(got) == set(want)
        assert all(got[k][0] == pytest.approx(want[k]) for k in want)


def test_leaks(spark, sf_dir, docs):
    bench = spark.read.parquet(f"{sf_dir}/benchmark.parquet")
    item = bench.where("length(text) > 150").first()
    w = item.text.split()
    near = " ".join(w[: len(w) // 2] + ["changed"] + w[len(w) // 2 :])
    half = " ".join(w[: len(w) // 3])
    rows = [(1, "x y z " * 300 + item.text + " a b c" * 300), (2, near), (3, half), (4, None), (5, ""), (None, item.text), (2, near)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string").withColumn("item_id", F.lit("clash"))
    got = Counter((r.doc_id, r.item_id) for r in D.find_leaks(df, bench).collect())
    assert got == Counter({(1, item.item_id): 1, (2, item.item_id): 2, (None, item.item_id): 1})
    assert Counter((r.doc_id, r.item_id) for r in D.find_leaks(df, bench, per_pass=7).collect()) == got
    left = D.drop_contaminated(df, bench)
    assert sorted(r.doc_id for r in left.collect()) == [3, 4, 5] and left.columns == df.columns
    assert D.find_leaks(df.limit(0), bench).count() == 0 and D.find_leaks(df, bench.limit(0)).count() == 0


def test_leaks_equal_shingle_overlap(spark, sf_dir, docs, texts):
    bench = spark.read.parquet(f"{sf_dir}/benchmark.parquet")
    grams = {r.item_id: D.shingles(D.tokens(r.text.lower())) for r in bench.collect()}
    want = {(i, k) for i, t in texts for own in [D.shingles(D.tokens((t or "").lower()))] for k, g in grams.items() if len(g & own) == len(g)}
    got = {(r.doc_id, r.item_id) for r in D.find_leaks(docs, bench).collect()}
    assert want <= got


# --- fingerprints ---------------------------------------------------------------------


def plain_print(t, k=3):
    w = words(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    if not w:
        return 0
    hashes = [xxhash.xxh64_intdigest(" ".join(w[i : i + k]).encode(), 42) for i in range(max(1, len(w) - k + 1))]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def test_simhash(docs, texts):
    rows = simhash.group_documents(docs).collect()
    want = [(i, plain_print(t)) for i, t in texts]
    assert Counter((r.doc_id, int(r.fingerprint, 16)) for r in rows) == Counter(want)
    fps = sorted({f for _, f in want})
    root = {f: f for f in fps}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, a in enumerate(fps):
        for b in fps[i + 1 :]:
            if (a ^ b).bit_count() <= 2:
                root[find(a)] = find(b)
    least = {}
    for i, f in want:
        if i is not None:
            least[find(f)] = min(i, least.get(find(f), i))
    assert all(r.component_id == least.get(find(int(r.fingerprint, 16))) for r in rows)


def test_links_are_all_pairs_within_two_bits(spark):
    rng = random.Random(5)
    fps = {rng.getrandbits(64) for _ in range(60)}
    for f in list(fps):
        for n in (1, 2, 2, 3):
            x = f
            for b in rng.sample(range(64), n):
                x ^= 1 << b
            fps.add(x)
    signed = sorted(f - (1 << 64) if f >> 63 else f for f in fps)
    got = {(r.a, r.b) for r in simhash.link(spark.createDataFrame([(f,) for f in signed], "fp bigint")).collect()}
    want = {(a, b) for i, a in enumerate(signed) for b in signed[i + 1 :] if ((a ^ b) & (2**64 - 1)).bit_count() <= 2}
    assert got == want and len(want) > 100


def test_components(spark):
    rng = random.Random(6)
    edges = [(i, i + 1) for i in range(40)] + [(100, i) for i in range(101, 130)] + [(rng.randint(200, 260), rng.randint(200, 260)) for _ in range(40)]
    edges = [(a, b) for a, b in edges if a != b]
    root = {x: x for e in edges for x in e}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in edges:
        x, y = sorted((find(a), find(b)))
        root[y] = x
    got = {r.node: r.root for r in simhash.components(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    assert got == {x: find(x) for x in root}
    assert simhash.components(spark.createDataFrame([], "a bigint, b bigint")).count() == 0


def test_sketches_never_part_similar_sets():
    """Differing bits of odd sketches, of one width or folded, are at most differing hashes."""
    rng = np.random.default_rng(1)
    for n in (1, 5, 15, 16, 17, 300):
        a = rng.integers(0, 2**63, n).astype(np.uint64)
        b = np.unique(np.r_[a[n // 10 :], rng.integers(0, 2**63, n // 10 + 1).astype(np.uint64)])
        x, y = (np.frombuffer(near_copies.odd_sketch(s), dtype=np.uint8) for s in (a, b))
        if len(y) > len(x):
            y = y.reshape(2, -1)[0] ^ y.reshape(2, -1)[1]
        assert np.bitwise_count(x ^ y).sum() <= len(set(a.tolist()) ^ set(b.tolist()))


def test_bands_meet_at_the_similarity():
    """Keys agree as often as least hashes do: 0.8 to the rows' power of the bands of a pair at 0.8."""
    rng = np.random.default_rng(2)
    met = []
    for n in (40, 400):
        for _ in range(300):
            both = rng.integers(0, 2**64, 10 * n // 8, dtype=np.uint64)
            a, b = both[: 9 * n // 8], both[n // 8 : 10 * n // 8]
            met.append((near_copies.band_keys(a) == near_copies.band_keys(b)).sum())
    share = np.mean(met) / near_copies.BANDS
    assert min(met) > 0 and abs(share - 0.8**near_copies.BAND_ROWS) < 0.03


def test_near_copies(spark):
    rng = random.Random(7)
    vocabulary = [f"w{i}" for i in range(3000)]
    rows, kept = [], set()
    for g in range(30):
        base = [rng.choice(vocabulary) for _ in range(200)]
        rows.append((1000 * g, " ".join(base)))
        kept.add(1000 * g)
        for c in range(1, rng.choice([1, 2, 8])):
            w = list(base)
            for _ in range(rng.choice([0, 1, 2])):
                w[rng.randrange(200)] = rng.choice(vocabulary)
            rows.append((1000 * g + c, " ".join(w)))
    rows += [(5, None), (6, ""), (None, "only words without id"), (7, "a b"), (7, "a b")]
    rng.shuffle(rows)
    df = spark.createDataFrame(rows, "doc_id bigint, text string").withColumn("node", F.lit("clash")).withColumn("_el_at", F.lit(1))
    out = near_copies.drop_near_copies(df)
    got = Counter(r.doc_id for r in out.collect())
    assert out.columns == df.columns
    # Texts without words are one group: the least id of them stays.
    assert got == Counter({i: 1 for i in kept | {5, 7, None}})
    assert near_copies.drop_near_copies(df.limit(0)).count() == 0


# --- quality --------------------------------------------------------------------------


def plain_measures(t):
    t = t or ""
    w = words(t)
    n = len(w)
    c = Counter(tuple(w[i : i + 8]) for i in range(n - 7))
    covered = {k for i in range(n - 7) if c[tuple(w[i : i + 8])] > 1 for k in range(i, i + 8)}
    lines = [x for x in t.split("\n") if words(x)]
    return n, sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), len(covered)


def test_quality(docs, texts):
    rows = quality.judge(docs).collect()
    got = Counter((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) for r in rows)
    want = Counter()
    for i, t in texts:
        m = plain_measures(t)
        want[(i, *m, m[0] < 20 or 100 * m[4] > 30 * m[0])] += 1
    assert got == want
    assert not any(r.kept and r.base_failed for r in rows)


def test_frequent_lines_go(spark):
    body = "a{0} b{0} c{0} d{0} e{0} f{0} g{0} h{0} i{0} j{0} k{0} l{0} m{0} n{0} o{0} p{0} q{0} r{0} s{0} t{0} u{0}"
    foot = "Read  more on our site"
    rows = [(i, f"{body.format(i)}\n{foot.upper() if i % 2 else foot}", "h") for i in range(12)]
    rows += [(i, (foot + "\n") * 6, "h") for i in range(20, 22)]
    rows += [(100 + i, body.format("same"), "copies") for i in range(50)]
    rows += [(200, f"{body.format(200)}\n{foot}", None)]
    df = spark.createDataFrame(rows, "doc_id int, text string, source string").withColumn("_drop", F.lit(1))
    kept = {r.doc_id for r in quality.judge(df).collect() if r.kept}
    assert kept == set(range(12)) | set(range(100, 150)) | {200}
    out = {r.doc_id: r.text for r in quality.clean(df).collect()}
    assert set(out) == kept and out[0] == body.format(0) and foot in out[200]
    assert quality.clean(df).columns == df.columns
    assert quality.judge(df.limit(0)).count() == 0 and quality.clean(df.limit(0)).count() == 0


# --- toxicity -------------------------------------------------------------------------


def edits(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
        row = new
    return row[-1]


def test_automaton_finds_all_within_one_edit():
    rng = random.Random(8)
    terms = {"".join(rng.choice("abc") for _ in range(rng.randint(5, 7))): 1.0 for _ in range(25)}
    trie = toxicity.Trie(terms, {})
    for _ in range(3000):
        w = "".join(rng.choice("abcd") for _ in range(rng.randint(3, 8)))
        best = min(edits(w, t) for t in terms)
        got = trie.walk(w)
        assert (got is None) == (best > 1)
        if got:
            assert got[1] == best and edits(w, got[0]) == best


def test_context():
    trie = toxicity.Trie({"idiot": 5.0}, {}, frozenset({"idiom"}))
    said, quoted = toxicity.features("you idiot", trie), toxicity.features('he wrote "idiot" there', trie)
    assert said[3] > quoted[3] == 0.0 and quoted[2] > 0
    assert trie.hit("idi0t")[0] == "exact" and trie.hit("idiiot")[0] == "fuzzy" and trie.hit("idiom") is None
    assert toxicity.features(None, trie) == toxicity.features("fine", trie) == [0.0] * toxicity.FEATURES


def test_scores(spark, sf_dir):
    """Held-out labels of a larger table: ranked and predicted well."""
    big = sf_dir.replace("sf0.001", "sf0.01")
    docs, labels = (spark.read.parquet(f"{big}/{t}.parquet") for t in ("documents", "labels"))
    rows = toxicity.score_documents(docs, labels).collect()
    y = {r.doc_id: r.toxic for r in labels.collect()}
    pos = [r.score for r in rows if r.held_out and y.get(r.doc_id) == 1]
    neg = [r.score for r in rows if r.held_out and y.get(r.doc_id) == 0]
    auc = sum((a > b) + 0.5 * (a == b) for a in pos for b in neg) / (len(pos) * len(neg))
    assert auc > 0.85
    assert sum(s >= 0.7 for s in neg) / len(neg) < 0.05
    again = toxicity.score_documents(docs.repartition(3), labels.repartition(2)).collect()
    assert {r.doc_id: round(r.score, 6) for r in rows} == {r.doc_id: round(r.score, 6) for r in again}


def test_scores_of_odd_rows(spark, docs, empty, sf_dir):
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    rows = toxicity.score_documents(docs, labels).collect()
    assert len(rows) == docs.count() and all(0 <= r.score <= 1 for r in rows)
    assert toxicity.score_documents(empty, labels).count() == 0
    none = toxicity.score_documents(docs, labels.limit(0)).select("score").distinct().collect()
    assert len(none) == 1 and none[0].score == pytest.approx(toxicity.PRIOR)


def test_leaks_with_changed_words(spark, sf_dir):
    """Two words in forty changed are still a leak; the same words in another order are none."""
    bench = spark.read.parquet(f"{sf_dir}/benchmark.parquet")
    rng = random.Random(4)
    rows = []
    for r in bench.orderBy("item_id").limit(12).collect():
        w = r.text.split()
        edited, mixed = list(w), list(w)
        for at in (2, len(w) // 3)[: max(1, len(w) // 20)]:
            edited[at] = "changed"
        rng.shuffle(mixed)
        rows += [(r.item_id, "filler words here " * 40 + " ".join(edited)), (1000 + r.item_id, " ".join(mixed))]
    found = {r.doc_id for r in D.find_leaks(spark.createDataFrame(rows, "doc_id bigint, text string"), bench).collect()}
    assert found == {i for i, _ in rows if i < 1000}


def test_leak_after_partial_quotes():
    """A whole item is found behind lone quotes of its pieces, which have the same best score."""
    item = [f"q{i}" for i in range(45)] + ["end."] + [f"a{i}" for i in range(13)]
    index = D.Index([(1, " ".join(item)), (2, "another item of the test with other words")])
    filler = [f"f{i}" for i in range(400)]
    quotes = [*item[:29], *filler, *item[29:], *filler]
    assert not index.check(" ".join(quotes))
    assert [h[0] for h in index.check(" ".join([*quotes, *item]))] == [1]
    assert [h[0] for h in index.check(" ".join([*item, *filler, *quotes]))] == [1]
    assert D.places([0, 32, 96, 128, 512]) == [(0, 96), (96, 192), (512, 576)]


def kept_of_groups(rows, least=0.8):
    """The least ids of the components of all pairs at the similarity, by brute force."""
    sets = [(i, {tuple(w[j : j + 5]) for j in range(max(1, len(w) - 4))}) for i, t in rows for w in [t.split()]]
    root = {i: i for i, _ in rows}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for at, (i, a) in enumerate(sets):
        for j, b in sets[at + 1 :]:
            if len(a & b) >= least * len(a | b):
                x, y = sorted((find(i), find(j)))
                root[y] = x
    return {find(i) for i, _ in rows}


def test_near_copies_at_the_limit(spark):
    """A template's copies just around the similarity: groups are those of all pairs."""
    rng = random.Random(11)
    base = [f"w{i}" for i in range(204)]
    rows = []
    for i in range(120):
        w = list(base)
        for at in rng.sample(range(204), rng.choice([2, 3, 4, 5])):
            w[at] = f"x{rng.random()}"
        rows.append((i, " ".join(w)))
    want = kept_of_groups(rows)
    assert 1 < len(want) < 120
    for parts, tile in ((1, near_copies.TILE), (3, 8)):
        df = spark.createDataFrame(rows, "doc_id bigint, text string").repartition(parts, "text")
        assert {r.doc_id for r in near_copies.drop_near_copies(df, tile=tile).collect()} == want


def test_near_copies_with_repeated_lines(spark):
    """How often a line repeats doesn't count."""
    words = [f"w{i}" for i in range(1000)]
    line = [f"l{i}" for i in range(10)]
    rows = [(1, " ".join(words)), (2, " ".join(words + line * 20)), (3, " ".join(words + line * 40))]
    assert kept_of_groups(rows) == {1}
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    assert [r.doc_id for r in near_copies.drop_near_copies(df).collect()] == [1]


def test_near_copies_of_all_lengths(spark):
    """Lone pairs of a similarity of 0.8 or little more are found, short ones too."""
    rng = random.Random(12)
    rows = []
    for g in range(300):
        n = rng.choice([4, 8, 12, 20, 40, 80])
        w = [f"g{g}w{i}" for i in range(n + 4)]
        rows += [(2 * g, " ".join(w)), (2 * g + 1, " ".join(w + [f"x{g}e{i}" for i in range(n // 4)]))]
    assert kept_of_groups(rows) == set(range(0, 600, 2))
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    assert {r.doc_id for r in near_copies.drop_near_copies(df).collect()} == set(range(0, 600, 2))


def test_documents_or_texts_are_counted(spark):
    """A line counts in each document, or in each different text; copies don't wear their text down."""
    body = " ".join("b{0}x%d" % j for j in range(25))
    rows = [(i, body.format(i) + ("\nUsed under the license" if i < 30 else ""), "big") for i in range(600)]
    rows += [(1000 + i, body.format("copied") + "\nUsed under the license", "big") for i in range(20)]
    df = spark.createDataFrame(rows, "doc_id int, text string, source string")
    gone = lambda **o: {r.doc_id for r in quality.judge(df, **o).where("n_removed_words = 4").collect()}
    assert gone() == set(range(30)) | set(range(1000, 1020))
    assert gone(each_text=True) == set()
    assert quality.judge(df).where("kept").count() == 620 == quality.clean(df).count()


def test_near_copies_do_not_wear_each_other_down(spark):
    """Lines of eighty texts that differ in one line of twelve stay; a license of others goes."""
    rng = random.Random(3)
    base = [" ".join(f"b{j}x{i}" for i in range(8)) for j in range(12)]
    rows = []
    for i in range(80):
        lines = list(base)
        lines[rng.randrange(12)] = f"changed {i} " + " ".join(f"c{i}x{k}" for k in range(6))
        rows.append((i, "\n".join(lines), "s"))
    rows += [(1000 + i, " ".join(f"d{i}x{k}" for k in range(40)) + "\nUsed under the license", "s") for i in range(60)]
    df = spark.createDataFrame(rows, "doc_id int, text string, source string")
    got = quality.judge(df).collect()
    assert all(r.kept for r in got)
    assert {r.doc_id for r in got if r.n_removed_words} == {1000 + i for i in range(60)}


def plain_leaks(index, text):
    """The verification without pruning: every passage's score by adding weights, then overlaps."""
    w = D.tokens((text or "").lower())
    starts = defaultdict(list)
    for s in range(0, max(1, len(w) - D.STRIDE), D.STRIDE):
        score = defaultdict(float)
        for term in {index.term[x] for x in w[s : s + D.PASSAGE] if x in index.term}:
            for p, x in zip(index.docs[term], index.weights[term], strict=True):
                score[p] += x
        for item in {index.pieces[p] for p, x in score.items() if x >= D.MIN_SCORE - 1e-9}:
            starts[item].append(s)
    found = set()
    for item, at in starts.items():
        item_id, every, q, n_q, a, n_a, length = index.items[item]
        while at:
            place, at = [at[0]], at[1:]
            while at and at[0] < place[-1] + D.PASSAGE:
                place.append(at.pop(0))
            around = w[max(0, place[0] - length) : place[-1] + D.PASSAGE + length]
            grams = lambda k, around=around: {tuple(around[i : i + k]) for i in range(max(1, len(around) - k + 1))}
            parts = (len(every & grams(min(5, length))) / len(every), len(q & grams(n_q)) / len(q), len(a & grams(n_a)) / len(a) if a else 1.0)
            if parts[0] >= D.MIN_OVERLAP and parts[1] >= D.MIN_QUESTION and parts[2] >= D.MIN_ANSWER:
                found.add(item_id)
    return found


def test_leaks_equal_brute_force(spark, sf_dir, docs, texts, index):
    items = [r.text for r in spark.read.parquet(f"{sf_dir}/benchmark.parquet").orderBy("item_id").limit(40).collect()]
    rng = random.Random(9)
    made = []
    for i, t in enumerate(items):
        w = t.split()
        for _ in range(len(w) // 12 + i % 3):
            w[rng.randrange(len(w))] = f"changed{rng.random()}"
        made.append((10_000 + i, " ".join([f"f{j}" for j in range(i * 7)] + w + [f"g{j}" for j in range(90)])))
    df = docs.select("doc_id", "text").unionByName(spark.createDataFrame(made, "doc_id bigint, text string"))
    bench = spark.read.parquet(f"{sf_dir}/benchmark.parquet")
    got = Counter((r.doc_id, r.item_id) for r in D.find_leaks(df, bench).collect())
    want = Counter((i, k) for i, t in [*texts, *made] for k in plain_leaks(index, t))
    assert got == want and len(want) > 20


@pytest.mark.parametrize("kind", ["int", "string", "double", "decimal(9,0)", "smallint"])
def test_item_ids_of_any_type(spark, kind):
    item = "which words does the item of this test hold for certain? all of these words here and no other ones"
    bench = spark.createDataFrame([(7, item), (7, item)], "item_id int, text string").withColumn("item_id", F.col("item_id").cast(kind))
    df = spark.createDataFrame([(1, item)], "doc_id bigint, text string")
    assert D.find_leaks(df, bench).count() == 1


def test_scores_equal_plain_python(spark, sf_dir, docs, texts):
    """Every row's score is that of the fitted model, recomputed without the query."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    model = toxicity.fit(docs, labels)
    trie = toxicity.Trie(model.weights, model.stems, model.clean)
    want = Counter()
    for i, t in texts:
        z = model.beta[0] + sum(b * (x - m) / s for b, x, m, s in zip(model.beta[1:], toxicity.features(t, trie), model.mean, model.scale, strict=True))
        want[i, round(1 / (1 + np.exp(-np.clip(z, -30, 30))), 9)] += 1
    got = Counter((r.doc_id, round(r.score, 9)) for r in toxicity.score_documents(docs, labels, model).collect())
    assert got == want


def test_labels_that_differ_or_clash(spark):
    """Of differing labels toxic wins; repeated rows of a labelled id are one example."""
    ids = [i for i in range(60) if zlib.crc32(str(i).encode()) % 3 != 1]
    df = spark.createDataFrame([(i, f"text {i}", "c") for i in ids for _ in range(3)], "doc_id int, text string, toxic string")
    labels = spark.createDataFrame([(i, 0) for i in ids] + [(i, 1) for i in ids[:5]], "doc_id int, toxic int")
    sample = toxicity.sample_labelled(df, labels).collect()
    assert len(sample) == len(ids) and sum(r.toxic for r in sample) == 5
    assert toxicity.score_documents(df, labels).count() == len(df.collect())


def test_frequent_lines_go_in_large_hosts(spark):
    """A line of many texts goes where it is a small share of the host's; a rarer one stays."""
    body = " ".join("b{0}x%d" % j for j in range(25))
    rows = [(i, body.format(i) + ("\nUsed under the license" if i < 45 else "\nA rarer line" if i < 80 else ""), "big") for i in range(600)]
    df = spark.createDataFrame(rows, "doc_id int, text string, source string")
    removed = {r.doc_id: r.n_removed_words for r in quality.judge(df).collect()}
    assert removed == {i: 4 if i < 45 else 0 for i in range(600)}
    out = {r.doc_id: r.text for r in quality.clean(df).collect()}
    assert len(out) == 600 and out[3] == body.format(3) and out[50].endswith("A rarer line")


def test_context_of_long_quotations():
    """A quotation counts whatever its length, and what follows it is said."""
    trie = toxicity.Trie({"idiot": 5.0}, {})
    long = "word " * 200
    inside = toxicity.features(f'here "{long} idiot {long}" end', trie)
    assert inside[2] > 0 and inside[3] == 0.0
    between = toxicity.features(f'here "{long}" you idiot "short" end', trie)
    assert between[2] == 0.0 and between[3] > 0
    assert toxicity.features('"' + long * 2000 + "idiot", trie)[2] == 0.0
