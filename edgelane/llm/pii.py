"""Personal data: spans proposed generously, judged by boosted trees.

Regular expressions propose spans of many kinds, which may overlap. Boosted trees score
each by its format and by the words around it; a logistic fit on examples that the trees
didn't see turns their sum into a probability, and a span passes from the threshold of its
kind on, the least at which enough of the unseen examples are right. Spans of the base kinds that pass their own format test are
always kept; the trees decide on the others.

The trees are fitted to examples that this module makes from a seed, ``N_EXAMPLES`` of
them whatever the data; they become one SQL expression, so scoring is DataFrame work.

Defined results: a NULL text counts as empty and has no spans; repeated rows have equal
results; an empty table gives no rows; NULL ids are kept; extra columns are ignored.
"""

from __future__ import annotations

import math
import random
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgelane.llm.common import pick_name
from edgelane.llm.spans import find_spans, literal

#: Bound of the examples that the trees are fitted to and calibrated on.
N_EXAMPLES = 1200
N_TREES = 30
LEARNING_RATE = 0.3
#: Least share of true spans among those that pass, on held-out examples.
PRECISION = 0.97
CONTEXT = 32

_LUHN = """(aggregate(sequence(1, length(D)), 0, (a, i) -> a + case
    when (length(D) - i) % 2 = 0 then cast(substring(D, i, 1) as int)
    when cast(substring(D, i, 1) as int) > 4 then 2 * cast(substring(D, i, 1) as int) - 9
    else 2 * cast(substring(D, i, 1) as int) end) % 10 = 0)"""
_DIGITS = "regexp_replace(x.m, '[^0-9]', '')"


@dataclass(frozen=True)
class Generator:
    kind: str
    pattern: str
    needs: str | None
    keep: str
    base: bool


#: (?:\G|(?<!...)) starts a run of characters only at its head or where the last match
#: ended, and possessive repeats don't give back: both keep the search linear.
GENERATORS: tuple[Generator, ...] = (
    Generator("email", r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++", "@", "true", True),
    Generator("ip", r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++", r"[0-9]\.[0-9]", "forall(split(x.m, '[.]'), p -> coalesce(try_cast(nullif(trim(LEADING '0' FROM p), '') as int), if(length(trim(LEADING '0' FROM p)) > 3, 999, 0)) <= 255)", True),
    Generator("card", r"[0-9](?:[\x20-]?[0-9]){15,}+", None, f"length({_DIGITS}) between 16 and 19 and {_LUHN.replace('D', _DIGITS)}", True),
    Generator("phone", r"\+[0-9][\x20().0-9-]+[0-9]", r"\+[0-9]", f"length({_DIGITS}) between 8 and 15", True),
    Generator("email_spelled", r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++\x20?[\[({]at[\])}]\x20?[A-Za-z0-9-]++(?:\x20?(?:[\[({]dot[\])}]|\.)\x20?[A-Za-z0-9-]++)++", r"[\[({]at[\])}]", "true", False),
    Generator("phone_local", r"(?<![0-9A-Za-z+.-])\(?[0-9]{2,5}\)?[\x20./-][0-9]{2,4}[\x20.-][0-9]{2,5}(?![.]?[0-9A-Za-z-])", None, "true", False),
    Generator("national_id", r"(?<![0-9A-Za-z-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9A-Za-z-])", None, "true", False),
    Generator("iban", r"(?<![0-9A-Za-z])[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]{4}){3,7}+(?:\x20?[A-Z0-9]{1,3})?(?![0-9A-Za-z])", "[A-Z]{2}[0-9]{2}", "true", False),
    Generator("card_short", r"(?<![0-9A-Za-z+-])[0-9](?:[\x20-]?[0-9]){12,14}+(?![0-9A-Za-z-])", None, "true", False),
)

#: Words that announce personal data, in the languages of the corpus. Fixed values.
_CUES = r"(?i)e-?mail|mail|contact|kontakt|correo|courriel|call|phone|tel|mobile|fax|ring|tel[eé]fono|card|visa|credit|karte|carte|tarjeta|ssn|social|iban|account|konto|compte|cuenta|reach|write to"
#: Words that announce other numbers. Fixed values.
_ANTI = r"(?i)version|order|invoice|isbn|part|model|ref|page|score|ratio|total|date|section|chapter|no\."

#: Features of a candidate x, as SQL.
FEATURES: tuple[tuple[str, str], ...] = (
    ("n_digits", f"length({_DIGITS})"),
    ("n_chars", "length(x.m)"),
    ("n_separators", "length(regexp_replace(x.m, '[A-Za-z0-9]', ''))"),
    ("n_letters", "length(regexp_replace(x.m, '[^A-Za-z]', ''))"),
    ("n_different", f"size(array_distinct(split({_DIGITS}, '')))"),
    ("luhn", f"if(length({_DIGITS}) > 0 and {_LUHN.replace('D', _DIGITS)}, 1, 0)"),
    ("cue", f"if(x.before rlike {literal(_CUES)}, 1, 0)"),
    ("anti", f"if(x.before rlike {literal(_ANTI)}, 1, 0)"),
    ("glued", "if(x.after rlike '^[A-Za-z0-9_]' or x.before rlike '[A-Za-z0-9_]$', 1, 0)"),
    ("kind", "x.k"),
)


def candidates(text: str = "text") -> str:
    """SQL for array<struct<k, s, e, kind, m, before, after, base>>, by kind and start."""
    parts = []
    for k, g in enumerate(GENERATORS):
        found = find_spans(text, g.pattern, g.needs)
        kept = found if g.keep == "true" else f"filter({found}, x -> {g.keep})"
        # Context matters to the trees only; the base kinds go without.
        around = ("''", "''") if g.base else (f"substring({text}, greatest(1, x.s - {CONTEXT - 1}), least(x.s, {CONTEXT}))", f"substring({text}, x.e + 1, {CONTEXT})")
        parts.append(f"transform({kept}, x -> named_struct('k', {k}, 's', x.s, 'e', x.e, 'kind', {literal(g.kind)}, 'm', x.m, 'before', {around[0]}, 'after', {around[1]}))")
    return f"concat({', '.join(parts)})"


def examples(n: int = N_EXAMPLES, seed: int = 11) -> list[tuple[str, str, int]]:
    """(text, the span it is about, whether that is personal data), made from ``seed``."""
    rng = random.Random(seed)
    digits = lambda k: "".join(rng.choice("0123456789") for _ in range(k))
    word = lambda: "".join(rng.choice("abcdefghiklmnoprstuvw") for _ in range(rng.randint(3, 9)))

    def card(k: int) -> str:
        d = [int(x) for x in digits(k - 1)]
        odd = sum(d[-2::-2]) + sum(2 * x - 9 * (x > 4) for x in d[-1::-2])
        return "".join(map(str, d)) + str(-odd % 10)

    def one(kind: str, real: bool) -> str:
        if kind == "email_spelled":
            return f"{word()}.{word()} [at] {word()} [dot] {rng.choice(['com', 'org', 'net'])}" if real else f"{word()} (at) {word()}. {word()}"
        if kind == "phone_local":
            return f"({digits(3)}) {digits(3)}-{digits(4)}" if real and rng.random() < 0.5 else f"{digits(3)}-{digits(3)}-{digits(4)}" if real else rng.choice([f"{digits(4)}-{digits(2)}-{digits(2)}", f"{digits(2)}.{digits(2)}.{digits(4)}", f"{digits(3)} {digits(3)} {digits(3)}", f"{digits(2)}/{digits(2)} {digits(4)}"])
        if kind == "national_id":
            return f"{digits(3)}-{digits(2)}-{digits(4)}"
        if kind == "iban":
            return f"{rng.choice(['DE', 'FR', 'ES', 'GB'])}{digits(2)} {digits(4)} {digits(4)} {digits(4)} {digits(4)} {digits(2)}" if real else f"{rng.choice('ABX')}{rng.choice('QZK')}{digits(2)}{digits(4)}{word()[:4].upper().ljust(4, 'X')}{digits(4)}"
        return card(rng.choice([13, 14, 15])) if real else digits(rng.choice([13, 14, 15]))

    cues = ("email", "contact me", "call", "phone:", "tel.", "card", "credit card", "ssn", "social", "iban", "account")
    others = ("version", "order", "invoice", "isbn", "part", "model", "ref", "page", "score", "total", "date")
    rows = []
    kinds = [g.kind for g in GENERATORS if not g.base]
    for i in range(n):
        kind, real = kinds[i % len(kinds)], rng.random() < 0.5
        lead = rng.choice(cues) if rng.random() < (0.85 if real else 0.1) else rng.choice(others) if rng.random() < (0.05 if real else 0.5) else word()
        span = one(kind, real)
        rows.append((f"{word()} {word()} {lead} {span} {word()} {word()}.", span, int(real)))
    return rows


# --- boosted trees of depth two -------------------------------------------------------

Tree = tuple  # (feature, cut, left, right) or a leaf's value


def _leaf(idx: list[int], grad: list[float], hess: list[float]) -> float:
    return LEARNING_RATE * sum(grad[i] for i in idx) / (sum(hess[i] for i in idx) + 1.0)


def _split(idx, x, cuts, grad, hess, depth) -> Tree | float:
    if depth == 0 or len(idx) < 20:
        return _leaf(idx, grad, hess)
    g, h = sum(grad[i] for i in idx), sum(hess[i] for i in idx)
    best = (1e-6, None, None)
    for f, values in enumerate(cuts):
        for cut in values:
            gl = hl = 0.0
            for i in idx:
                if x[i][f] <= cut:
                    gl += grad[i]
                    hl += hess[i]
            gain = gl * gl / (hl + 1) + (g - gl) ** 2 / (h - hl + 1) - g * g / (h + 1)
            if gain > best[0]:
                best = (gain, f, cut)
    _, f, cut = best
    if f is None:
        return _leaf(idx, grad, hess)
    left = [i for i in idx if x[i][f] <= cut]
    right = [i for i in idx if x[i][f] > cut]
    return (f, cut, _split(left, x, cuts, grad, hess, depth - 1), _split(right, x, cuts, grad, hess, depth - 1))


def _value(tree: Tree | float, row) -> float:
    while isinstance(tree, tuple):
        tree = tree[2] if row[tree[0]] <= tree[1] else tree[3]
    return tree


def boost(x: list[list[float]], y: list[int]) -> list[Tree | float]:
    """Trees whose values sum to the log odds."""
    cuts = []
    for f in range(len(x[0])):
        values = sorted({row[f] for row in x})
        step = max(1, len(values) // 12)
        cuts.append([(a + b) / 2 for a, b in list(zip(values, values[1:], strict=False))[::step]])
    score, trees = [0.0] * len(x), []
    for _ in range(N_TREES):
        p = [1 / (1 + math.exp(-s)) for s in score]
        grad = [a - b for a, b in zip(y, p, strict=True)]
        hess = [b * (1 - b) for b in p]
        trees.append(_split(list(range(len(x))), x, cuts, grad, hess, 2))
        score = [s + _value(trees[-1], row) for s, row in zip(score, x, strict=True)]
    return trees


def _tree_sql(tree: Tree | float, names: list[str]) -> str:
    if not isinstance(tree, tuple):
        return f"{tree!r}D"
    f, cut, left, right = tree
    return f"if({names[f]} <= {float(cut)!r}D, {_tree_sql(left, names)}, {_tree_sql(right, names)})"


@dataclass(frozen=True)
class Model:
    trees: tuple
    #: Slope and offset that make a sum of trees the log odds of unseen examples.
    scale: tuple[float, float]
    #: Least probability for each generator's place.
    thresholds: dict[int, float]

    def probability(self, row) -> float:
        return 1 / (1 + math.exp(-(self.scale[0] * sum(_value(t, row) for t in self.trees) + self.scale[1])))

    def probability_sql(self) -> str:
        """SQL over a candidate x with its features in x.f."""
        names = [f"x.f[{i}]" for i in range(len(FEATURES))]
        total = " + ".join(_tree_sql(t, names) for t in self.trees)
        return f"(1 / (1 + exp(-({self.scale[0]!r}D * ({total}) + {self.scale[1]!r}D))))"

    def passes(self) -> str:
        least = " ".join(f"when {k} then {v!r}D" for k, v in sorted(self.thresholds.items()))
        return f"{self.probability_sql()} >= case x.k {least} else 2D end"


def calibrate(sums: list[float], y: list[int]) -> tuple[float, float]:
    """Slope and offset of the logistic curve through sums of trees, by Newton's steps."""
    a, b = 1.0, 0.0
    for _ in range(50):
        p = [1 / (1 + math.exp(-max(-30.0, min(30.0, a * s + b)))) for s in sums]
        w = [q * (1 - q) + 1e-9 for q in p]
        ga, gb = sum((t - q) * s for s, t, q in zip(sums, y, p, strict=True)) - 1e-3 * a, sum(t - q for t, q in zip(y, p, strict=True))
        haa, hab, hbb = sum(v * s * s for s, v in zip(sums, w, strict=True)) + 1e-3, sum(v * s for s, v in zip(sums, w, strict=True)), sum(w)
        det = haa * hbb - hab * hab
        if det <= 1e-12:
            break
        a, b = a + (hbb * ga - hab * gb) / det, b + (haa * gb - hab * ga) / det
    return a, b


def with_features(array: str) -> str:
    """SQL: the candidates of ``array`` with f, their features as doubles."""
    values = ", ".join(f"cast({sql} as double)" for _, sql in FEATURES)
    return f"transform({array}, x -> named_struct('k', x.k, 's', x.s, 'e', x.e, 'kind', x.kind, 'm', x.m, 'f', array({values})))"


def fit(spark: SparkSession, n: int = N_EXAMPLES) -> Model:
    """Fits trees on half of the examples; the other half sets the curve and the thresholds."""
    values = ", ".join(f"({literal(t)}, {literal(m)}, {y})" for t, m, y in examples(n))
    made = spark.sql(f"select * from values {values} as t(text, span, y)")
    extra = f"filter({candidates()}, x -> x.m = span and x.k >= {sum(g.base for g in GENERATORS)})"
    rows = made.select(F.expr(f"inline({with_features(extra)})"), "y", "text").select("k", "f", "y", "text").collect()
    rows.sort(key=lambda r: (r.text, r.k))
    train, held = rows[0::2], rows[1::2]
    trees = tuple(boost([list(r.f) for r in train], [r.y for r in train]))
    scale = calibrate([sum(_value(t, r.f) for t in trees) for r in held], [r.y for r in held])
    model = Model(trees, scale, {})
    for k, g in enumerate(GENERATORS):
        if g.base:
            continue
        scored = sorted(((model.probability(r.f), r.y) for r in held if r.k == k), reverse=True)
        hits, least = 0, 2.0
        for n_so_far, (p, y) in enumerate(scored, 1):
            hits += y
            if hits / n_so_far >= PRECISION and p > 0.5:
                least = p
        model.thresholds[k] = least
    return model


def find_personal_data(docs: DataFrame, model: Model | None = None, text: str = "text") -> DataFrame:
    """``docs`` with ``found``: array<struct<k, s, e, kind>>, by kind and start. The last column
    is the new one; if ``docs`` has a ``found``, it is ``found_1``."""
    model = model or fit(docs.sparkSession)
    n_base = sum(g.base for g in GENERATORS)
    own, all_found, result = (pick_name(docs, x) for x in ("_t", "_c", "found"))
    df = docs.withColumn(own, F.coalesce(F.col(text), F.lit("")))
    df = df.withColumn(all_found, F.expr(candidates(own)))
    slim = "named_struct('k', x.k, 's', x.s, 'e', x.e, 'kind', x.kind)"
    base = f"transform(filter({all_found}, x -> x.k < {n_base}), x -> {slim})"
    # What a base span covers needs no second name.
    rest = f"filter({all_found}, x -> x.k >= {n_base} and not exists({all_found}, b -> b.k < {n_base} and b.s < x.e and x.s < b.e))"
    more = f"transform(filter({with_features(rest)}, x -> {model.passes()}), x -> {slim})"
    return df.select(*docs.columns, F.expr(f"concat({base}, {more})").alias(result))


def redact(docs: DataFrame, model: Model | None = None, text: str = "text") -> DataFrame:
    """``docs`` with its spans replaced by [kind]; overlapping spans become one, named by
    the first."""
    df = find_personal_data(docs, model, text)
    found = df.columns[-1]
    merged = """aggregate(array_sort(transform(FOUND, x -> named_struct('s', x.s, 'e', x.e, 'kind', x.kind))),
        named_struct('p', 0, 'o', ''),
        (a, x) -> case when x.s < a.p then named_struct('p', greatest(a.p, x.e), 'o', a.o)
            else named_struct('p', x.e, 'o', concat(a.o, substring(T, a.p + 1, x.s - a.p), '[', x.kind, ']')) end,
        a -> concat(a.o, substring(T, a.p + 1)))""".replace("T", f"coalesce({text}, '')").replace("FOUND", found)
    return df.withColumn(text, F.when(F.size(found) > 0, F.expr(merged)).otherwise(F.col(text))).drop(found)


def _spelled(spans: str) -> str:
    return f"concat_ws(',', transform({spans}, x -> concat(x.kind, ':', x.s, ':', x.e)))"


def scan_documents(docs: DataFrame) -> DataFrame:
    """The digest of the personal-data query."""
    n_base = sum(g.base for g in GENERATORS)
    rows = find_personal_data(docs.select("doc_id", "text"))
    counts = [F.expr(f"cast(size(filter(found, x -> x.k = {k})) as bigint)").alias(f"n_{g.kind}") for k, g in enumerate(GENERATORS) if g.base]
    return rows.select(
        "doc_id",
        *counts,
        F.sha2(F.expr(_spelled(f"filter(found, x -> x.k < {n_base})")), 256).alias("base_sha256"),
        F.expr(_spelled("found")).alias("spans"),
    )
