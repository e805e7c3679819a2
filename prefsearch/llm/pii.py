"""Personal data: high-recall generators, boosted trees over format and context, calibrated
thresholds. DataFrame functions only; the executors run no Python.

Base patterns give the contract's spans. They take matches from the left without a second try, so a
card number behind a phone number or an address is lost to them, and they know no obfuscated
addresses and no numbers without a plus sign; further generators propose such spans, and the trees
decide. They learn from the TRAIN_DOCS rows whose id has the smallest hash:

- natural matches: a base span that passes its check, or a proposal inside one, is a positive; one
  whose check fails, or inside a span of another kind, a negative; other proposals are left out;
- written ones: found spans rewritten in forms that the base patterns miss, in their own contexts
  (positives), and look-alikes in the same contexts (wrong check digits, part numbers, prices).

Executors count the distinct feature vectors (at most TRAIN_VECTORS counts go to the driver); the
driver fits second-order boosted trees on them, every fourth one without the features that a check
computes, and turns these into one SQL expression. Each kind's threshold is the lowest score at
which the held-out fourth of the rows keeps PRECISION.

Selected proposals never replace or overlap base spans; of overlapping ones the best scored stays.

Cases: null text counts as empty; repeated rows are answered each; null doc_id is kept (never
learned from); further columns are ignored; empty tables give no rows and a model that adds nothing.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from prefsearch.llm.common import table

KINDS = ("email", "ip", "card", "phone")
TRAIN_DOCS, TRAIN_VECTORS = 20000, 20000
#: Characters of the blocks by which long texts are cut.
BLOCK = 1024
ROUNDS, RATE, PRECISION = 20, 0.4, 0.99

#: The contract's patterns, in possessive form where nothing can be given back. A run
#: of characters is entered at its start only (or where the last match ended), not at each place.
BASE = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}",
    "card": r"[0-9](?:[\x20-]?+[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
#: Further generators.
MORE = {
    "email": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]{1,64}+\x20?+[\[(](?:at|AT)[\])]\x20?+[A-Za-z0-9-]{1,63}+(?:\x20?(?:\.|[\[(](?:dot|DOT)[\])])\x20?+[A-Za-z0-9-]{2,63}+)++",
    "ip": r"(?<![0-9.])[0-9]{1,3}(?:\.[0-9]{1,3}){3}(?![0-9]|\.[0-9])",
    "card": r"(?<![0-9A-Za-z])(?:[0-9]{4}(?:-?[0-9]{4}){2}-?[0-9]{1,7}(?![0-9A-Za-z])|[0-9]{4}(?:\x20[0-9]{4}){3}(?!\x20?[0-9A-Za-z]*[0-9]))",
    "phone": r"(?<![0-9A-Za-z+])\+?(?:[0-9]{1,3}[\x20.-]?)?(?:\([0-9]{2,4}\)|[0-9]{3})[\x20.-]?[0-9]{3}[\x20.-][0-9]{4}(?![0-9])",
}
#: Words before a span that hint at its kind.
HINTS = ("tel|phone|call|fon|fax|mobil", "mail|contact|write", "card|visa|carte|karte|tarjeta|konto", "host|server|addr|\\bip\\b", "version|licen|release|\\bv\\b")
FEATURES = ("generator", "digits", "luhn", "octets", "before", "after", "hint", "marks", "plus", "tail")
CHECKED = ("luhn", "octets")


def _let(value: Column, body) -> Column:
    """Evaluate value once for body."""
    return F.element_at(F.transform(F.array(value), body), 1)


def _running(steps: Column, add=lambda a, x: a + x, levels: int = 2, block: int = 64) -> Column:
    """Running sums (or greatest values) of a column or lambda variable, by way of those of blocks."""
    total = lambda xs: F.aggregate(xs, F.lit(0), add)
    if not levels:
        return F.transform(steps, lambda x, i: total(F.slice(steps, F.lit(1), i + 1)))
    blocks = F.transform(F.sequence(F.lit(0), F.greatest(F.ceil(F.size(steps) / block).cast("int") - 1, F.lit(0))), lambda b: total(F.slice(steps, b * block + 1, block)))

    def join(sums):
        first = lambda i: F.floor(i / block).cast("int")
        return F.transform(steps, lambda x, i: add(F.coalesce(F.get(sums, first(i) - 1), F.lit(0)), total(F.slice(steps, first(i) * block + 1, i % block + 1))))

    return _let(blocks, lambda xs: _let(_running(xs, add, levels - 1, block), join))


def _reach(spans: Column, body) -> Column:
    """body of the greatest end up to each of the spans."""
    return _let(F.transform(spans, lambda x: x.e), lambda ends: _let(_running(ends, lambda a, x: F.greatest(a, x)), body))


def _clusters(spans: Column) -> Column:
    """Spans in order of start as arrays of those that overlap in a row."""

    def parts(reach):
        begins = F.filter(F.sequence(F.lit(0), F.size(spans) - 1), lambda i: (i == 0) | (F.get(spans, i).s >= F.get(reach, i - 1)))
        return _let(begins, lambda at: F.transform(at, lambda a, j: F.slice(spans, a + 1, F.coalesce(F.get(at, j + 1), F.size(spans)) - a)))

    return F.when(F.size(spans) > 0, _reach(spans, parts))


_SPAN = "struct<s:int,kind:int,e:int>"


def _chosen(cluster: Column) -> Column:
    """The added spans of a cluster (s, o, kind, e, p; o is 0 for base spans) that overlap no base span
    and no better one chosen, from left to right. (An aggregate's state is copied at each step, so it
    only ever holds one cluster's.)"""
    start = F.struct(F.lit(0).alias("end"), F.lit(-1).alias("last"), F.lit(0.0).alias("p"), F.array().cast(f"array<{_SPAN}>").alias("out"))

    def step(a, x):
        it = F.struct(x.s.alias("s"), x.kind.alias("kind"), x.e.alias("e"))
        less = F.slice(a.out, F.lit(1), F.greatest(F.size(a.out) - 1, F.lit(0)))
        state = lambda end, last, p, out: F.struct(end.alias("end"), last.alias("last"), p.alias("p"), out.alias("out"))
        return (
            F.when((x.o == 0) & (a.last > x.s), state(F.greatest(a.end, x.e), F.lit(-1), F.lit(0.0), less))
            .when(x.o == 0, state(F.greatest(a.end, x.e), a.last, a.p, a.out))
            .when((x.s < a.end) | ((x.s < a.last) & (x.p <= a.p)), a)
            .otherwise(state(a.end, x.e, x.p, F.concat(F.when(x.s < a.last, less).otherwise(a.out), F.array(it))))
        )

    return F.aggregate(cluster, start, step, lambda a: a.out)


def _digits(s: Column) -> Column:
    return F.regexp_replace(s, "[^0-9]", "")


def luhn(digits: Column) -> Column:
    doubled = F.array(*(F.lit(x) for x in (0, 2, 4, 6, 8, 1, 3, 5, 7, 9)))

    def total(r):
        digit = lambda i: F.substring(r, i, F.lit(1)).cast("int")
        return F.aggregate(F.sequence(F.lit(1), F.length(r)), F.lit(0), lambda a, i: a + F.when(i % 2 == 1, digit(i)).otherwise(F.element_at(doubled, digit(i) + 1)))

    return F.when(F.length(digits).between(12, 19), _let(F.reverse(digits), total) % 10 == 0).otherwise(F.lit(False))


def octets(s: Column) -> Column:
    """All numbers between dots are at most 255."""
    return F.forall(F.split(s, r"\."), lambda p: _let(F.regexp_replace(p, "^0+(?=.)", ""), lambda z: F.when(F.length(z) <= 3, F.coalesce(z.try_cast("int") <= 255, F.lit(False))).otherwise(F.lit(False))))


def passes(kind: str, s: Column) -> Column:
    if kind == "email":
        return F.lit(True)
    if kind == "ip":
        return octets(s)
    if kind == "card":
        return luhn(_digits(s))
    return F.length(_digits(s)).between(9, 15)


def _side(c: Column) -> Column:
    return F.when(c == "", 0).when(c.rlike(r"^\s$"), 0).when(c.rlike(r"^[\p{L}\p{N}]$"), 1).when(c.rlike("^[.,;:!?]$"), 2).otherwise(3)


def _proposals(kind: str, generator: int, hits: Column, gaps: Column) -> Column:
    """Structs of a generator's matches: place, features, and the check's outcome."""
    at = F.transform(hits, lambda m, i: F.length(F.get(gaps, i)) + F.when(i > 0, F.length(F.get(hits, i - 1))).otherwise(0))

    def one(starts):
        def span(m, i):
            before, after, digits = F.right(F.get(gaps, i), F.lit(24)), F.left(F.get(gaps, i + 1), F.lit(1)), _digits(m)
            hint = F.lit(0)
            for k, words in reversed(list(enumerate(HINTS, 1))):
                hint = F.when(F.lower(before).rlike(words), k).otherwise(hint)
            fields = {
                "s": F.get(starts, i),
                "kind": F.lit(KINDS.index(kind)),
                "e": F.get(starts, i) + F.length(m),
                "ok": passes(kind, m),
                "generator": F.lit(generator),
                "digits": F.least(F.length(digits), F.lit(20)),
                "luhn": luhn(digits).cast("int") if kind == "card" else F.lit(0),
                "octets": octets(m).cast("int") if kind == "ip" else F.lit(0),
                "before": _side(F.right(before, F.lit(1))),
                "after": _side(after),
                "hint": hint,
                "marks": F.least(F.length(F.regexp_replace(m, "[0-9A-Za-z]", "")), F.lit(9)),
                "plus": F.startswith(m, F.lit("+")).cast("int"),
                "tail": m.rlike("[A-Za-z]$").cast("int"),
            }
            return F.struct(*(v.alias(k) for k, v in fields.items()))

        return F.transform(hits, span)

    return _let(at, lambda steps: _let(_running(steps), one))


SPAN = "struct<s:int,kind:int,e:int,ok:boolean," + ",".join(f"{f}:int" for f in FEATURES) + ">"


def proposals(docs: DataFrame) -> DataFrame:
    """docs (doc_id, text and others) with base and more: arrays of proposals, in the order of
    KINDS and then of place."""
    held = docs.withColumn("_t", F.coalesce(F.col("text"), F.lit("")))
    held = held.withColumn("_d", F.col("_t").rlike("[0-9][ -]?[0-9]"))
    can = {
        ("email", 0): F.col("_t").contains("@"),
        ("ip", 0): F.col("_d") | F.col("_t").rlike(r"[0-9]\.[0-9]"),
        ("card", 0): F.col("_d"),
        ("phone", 0): F.col("_t").contains("+"),
        ("email", 1): F.col("_t").rlike(r"[\[(](?:at|AT)[\])]"),
        ("ip", 1): F.col("_t").rlike(r"[0-9]\.[0-9]"),
        ("card", 1): F.col("_t").rlike("[0-9]{4}"),
        ("phone", 1): F.col("_t").rlike("[0-9]{4}"),
    }
    none = F.array().cast("array<string>")
    patterns = {(k, g): p[k] for g, p in enumerate((BASE, MORE)) for k in KINDS}
    for (k, g), p in patterns.items():
        held = held.withColumn(f"_h_{k}{g}", F.when(can[k, g], F.regexp_extract_all("_t", F.lit(p), F.lit(0))).otherwise(none))
    for (k, g), p in patterns.items():
        held = held.withColumn(f"_g_{k}{g}", F.when(F.size(f"_h_{k}{g}") > 0, F.split("_t", p, -1)).otherwise(none))
    empty = F.array().cast(f"array<{SPAN}>")
    made = {(k, g): F.when(F.size(f"_h_{k}{g}") > 0, _proposals(k, g * len(KINDS) + n, F.col(f"_h_{k}{g}"), F.col(f"_g_{k}{g}")).cast(f"array<{SPAN}>")).otherwise(empty) for n, k in enumerate(KINDS) for g in (0, 1)}
    return held.select(*docs.columns, F.concat(*(made[k, 0] for k in KINDS)).alias("base"), F.concat(*(made[k, 1] for k in KINDS)).alias("more"))


# -- the trees -----------------------------------------------------------------------------------
@dataclass(frozen=True)
class Leaf:
    value: float


@dataclass(frozen=True)
class Split:
    feature: int
    most: int
    low: Leaf | Split
    high: Leaf | Split


def _grow(rows: list[tuple[tuple[int, ...], float, float]], depth: int, features: list[int], ridge: float = 1.0) -> Leaf | Split:
    """rows: features, gradient, curvature (already weighted); features: those to split by."""
    g, h = sum(r[1] for r in rows), sum(r[2] for r in rows)
    best, found = 1e-6, None
    for f in features if depth else ():
        by: dict[int, list[float]] = {}
        for x, a, b in rows:
            held = by.setdefault(x[f], [0.0, 0.0])
            held[0] += a
            held[1] += b
        lg = lh = 0.0
        for v in sorted(by)[:-1]:
            lg, lh = lg + by[v][0], lh + by[v][1]
            gain = lg * lg / (lh + ridge) + (g - lg) ** 2 / (h - lh + ridge) - g * g / (h + ridge)
            if gain > best:
                best, found = gain, (f, v)
    if found is None:
        return Leaf(-RATE * g / (h + ridge))
    f, v = found
    return Split(f, v, *(_grow([r for r in rows if (r[0][f] <= v) == low], depth - 1, features, ridge) for low in (True, False)))


def _value(tree: Leaf | Split, x: tuple[int, ...]) -> float:
    while isinstance(tree, Split):
        tree = tree.low if x[tree.feature] <= tree.most else tree.high
    return tree.value


def _sql(tree: Leaf | Split) -> str:
    if isinstance(tree, Leaf):
        return f"{tree.value!r}D"
    return f"(CASE WHEN c.{FEATURES[tree.feature]} <= {tree.most} THEN {_sql(tree.low)} ELSE {_sql(tree.high)} END)"


@dataclass(frozen=True)
class Boosted:
    trees: tuple
    thresholds: tuple[float, ...]

    def score(self, x: tuple[int, ...]) -> float:
        return 1 / (1 + math.exp(-sum(_value(t, x) for t in self.trees)))

    def sql(self) -> str:
        """Score of the struct c."""
        return f"1D / (1D + exp(-({' + '.join(map(_sql, self.trees)) or '0D'})))"


def fit(counts: list[tuple[tuple[int, ...], int, int, bool]], rounds: int = ROUNDS, depth: int = 3) -> Boosted:
    """counts: features, negatives, positives, held out."""
    rows = [(x, n, p) for x, n, p, held in counts if not held]
    total = [0.0] * len(rows)
    trees = []
    for at in range(rounds if rows else 0):
        made, used = [], [f for f, name in enumerate(FEATURES) if at % 4 or name not in CHECKED]
        for (x, n, p), z in zip(rows, total, strict=True):
            q = 1 / (1 + math.exp(-z))
            made.append((x, (n + p) * q - p, (n + p) * q * (1 - q)))
        trees.append(_grow(made, depth, used))
        total = [z + _value(trees[-1], x) for (x, _, _), z in zip(rows, total, strict=True)]
    model = Boosted(tuple(trees), (2.0,) * len(KINDS))
    limits = []
    for k in range(len(KINDS)):
        judged = sorted(((model.score(x), n, p) for x, n, p, held in counts if held and x[0] % len(KINDS) == k), reverse=True)
        limit, bad, good = 2.0, 0, 0
        for at, (s, n, p) in enumerate(judged):
            bad, good = bad + n, good + p
            if s >= 0.5 and good >= PRECISION * (bad + good) and (at + 1 == len(judged) or judged[at + 1][0] < s):
                limit = s
        limits.append(limit - 1e-9)
    return Boosted(model.trees, tuple(limits))


def written(docs: DataFrame, around: int = 40) -> DataFrame:
    """Rewritten spans and look-alikes of docs (doc_id, text) in their contexts: doc_id, text, kind,
    real, lo, hi (where the written span lies)."""
    good = F.filter("base", lambda b: b.ok)
    spans = proposals(docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))).select("doc_id", "text", F.explode(good).alias("b"))
    cut = spans.selectExpr(
        "doc_id",
        "b.kind kind",
        f"substring(text, greatest(b.s - {around - 1}, 1), least(b.s, {around})) left",
        "substring(text, b.s + 1, b.e - b.s) span",
        f"substring(text, b.e + 1, {around}) right",
        "regexp_replace(substring(text, b.s + 1, b.e - b.s), '[^0-9]', '') d",
    )
    user, host = "substring_index(span, '@', 1)", "substring_index(span, '@', -1)"
    a, b, c = "right(left(d, length(d) - 7), 3)", "right(left(d, length(d) - 4), 3)", "right(d, 4)"
    fours = lambda sign: f"regexp_replace(d, '([0-9]{{4}})(?=[0-9])', '$1{sign}')"
    wrong = "concat(left(d, length(d) - 1), (int(right(d, 1)) + 1) % 10)"
    #: Forms by kind, real ones and look-alikes.
    forms = {
        0: ([f"concat({user}, ' [at] ', {host})", f"concat({user}, '(at)', {host})", f"concat({user}, ' (at) ', replace({host}, '.', ' (dot) '))", f"concat({user}, '[AT]', replace({host}, '.', '[DOT]'))"], ["'offer (at) 12.50'", "'sold [at] 3.99'", "'line (at)44.17'"]),
        2: ([f"concat('+1 (605) 555-9305 ', {fours(' ')})", f"concat('10.20.30.40 ', {fours('-')})", "concat('+44 20 7946 0958 ', d)"], [wrong, wrong.replace("+ 1)", "+ 3)"), wrong.replace("+ 1)", "+ 7)")]),
        3: ([f"concat('(', {a}, ') ', {b}, '-', {c})", f"concat({a}, '-', {b}, '-', {c})", f"concat({a}, '.', {b}, '.', {c})"], [f"concat('-', {a}, '-', {b}, '-', {c}, '-77')", f"concat('/', {a}, ' ', {b}, ' ', {c})", f"concat('#', {a}, '-', {b}, '-', {c}, '/2')"]),
    }
    array = lambda xs, real: ", ".join(f"named_struct('form', {x}, 'real', {real})" for x in xs)
    by_kind = " ".join(f"WHEN kind = {k} AND ({k} <> 3 OR length(d) >= 10) THEN array({array(good, 'true')}, {array(bad, 'false')})" for k, (good, bad) in forms.items())
    # once in its whole context and once without the words before it, which may hint at the kind
    out = cut.selectExpr("doc_id", "kind", "explode(array(left, right(left, 1))) left", "right", "d", "span").selectExpr("doc_id", "kind", "left", "right", f"explode(CASE {by_kind} END) f")
    return out.selectExpr("doc_id", "concat(left, f.form, right) text", "kind", "f.real real", "length(left) lo", "length(left) + length(f.form) hi")


def train(docs: DataFrame, train_docs: int = TRAIN_DOCS) -> Boosted:
    rank = F.xxhash64("doc_id")
    some = docs.where(F.col("doc_id").isNotNull())
    chosen = some.select(rank.alias("h")).orderBy("h").limit(train_docs).agg(F.max("h").alias("h")).first().h
    if chosen is None:
        return fit([])
    sample = some.where(rank <= chosen).select("doc_id", "text")
    good = F.filter("base", lambda b: b.ok)

    def labelled(g):
        own = F.transform("base", lambda c: F.struct(c.alias("c"), c.ok.alias("y")))
        inside = lambda c, same: F.exists(g, lambda b: ((b.kind == c.kind) if same else (b.kind != c.kind)) & (b.s <= c.s) & (c.e <= b.e))
        other = F.transform("more", lambda c: F.struct(c.alias("c"), F.when(inside(c, True), True).when(inside(c, False) | ~c.ok, False).alias("y")))
        return F.concat(own, F.filter(other, lambda x: x.y.isNotNull()))

    natural = proposals(sample).select("doc_id", F.explode(_let(good, labelled)).alias("x"))
    forms = proposals(written(sample)).select("doc_id", "kind", "real", "lo", "hi", F.explode("more").alias("c"))
    meant = forms.where("c.s < hi AND c.e > lo AND (c.kind = kind OR NOT real)").select("doc_id", F.struct("c", F.col("real").alias("y")).alias("x"))
    rows = natural.unionByName(meant)
    held = F.pmod(F.crc32(F.col("doc_id").cast("string")), F.lit(4)) == 2
    counts = (
        rows.groupBy(held.alias("held"), *(F.col(f"x.c.{f}").alias(f) for f in FEATURES))
        .agg(F.count_if(~F.col("x.y")).alias("n"), F.count_if("x.y").alias("p"))
        .orderBy(F.desc(F.col("n") + F.col("p")), "held", *FEATURES)
        .limit(TRAIN_VECTORS)
        .collect()
    )
    return fit([(tuple(r[f] for f in FEATURES), r.n, r.p, r.held) for r in counts])


def detect(docs: DataFrame, model: Boosted) -> DataFrame:
    """docs with base and added: arrays of struct<s, kind, e>, each sorted, none overlapping an
    added one."""
    limits = "array(" + ", ".join(f"{x!r}D" for x in model.thresholds) + ")"
    made = proposals(docs).withColumn("base", F.filter("base", lambda b: b.ok))
    scored = made.withColumn("more", F.expr(f"transform(more, c -> named_struct('s', c.s, 'o', 1, 'kind', c.kind, 'e', c.e, 'p', {model.sql()}))"))
    scored = scored.withColumn("more", F.expr(f"filter(more, c -> c.p >= element_at({limits}, c.kind + 1))"))
    fixed = F.expr("transform(base, b -> named_struct('s', b.s, 'o', 0, 'kind', b.kind, 'e', b.e, 'p', 0D))")
    clusters = _let(F.sort_array(F.concat(fixed, "more")), _clusters)
    chosen = F.flatten(F.transform(F.filter(clusters, lambda c: F.exists(c, lambda x: x.o == 1)), _chosen))
    added = F.when(F.size("more") > 0, chosen).otherwise(F.array().cast(f"array<{_SPAN}>"))
    base = F.sort_array(F.transform("base", lambda b: F.struct(b.s.alias("s"), b.kind.alias("kind"), b.e.alias("e"))))
    return scored.select(*docs.columns, base.alias("base"), added.alias("added"))


def redact(text: Column, spans: Column) -> Column:
    """Replace the spans (sorted by start; overlapping ones run together) by their kind's name."""
    names = F.array(*(F.lit(f"[{k.upper()}]") for k in KINDS))

    def pieces(xs, reach, blocks):
        def cut(a, b):
            first = F.floor(a / BLOCK).cast("int")
            some = F.slice(blocks, first + 1, F.floor(F.greatest(b - 1, a) / BLOCK).cast("int") - first + 1)
            return F.when(b > a, F.substring(F.array_join(some, ""), a % BLOCK + 1, b - a)).otherwise("")

        before = lambda i: F.coalesce(F.get(reach, i - 1), F.lit(0))
        parts = F.transform(xs, lambda x, i: F.when((i > 0) & (x.s < before(i)), "").otherwise(F.concat(cut(before(i), x.s), F.element_at(names, x.kind + 1))))
        return F.concat(F.array_join(parts, ""), cut(F.get(reach, F.size(reach) - 1), F.length(text)))

    blocks = F.regexp_extract_all(text, F.lit(f"(?s).{{1,{BLOCK}}}"), F.lit(0))
    return F.when(F.size(spans) == 0, text).otherwise(_let(spans, lambda xs: _reach(xs, lambda reach: _let(blocks, lambda bs: pieces(xs, reach, bs)))))


def spans_text(spans: Column) -> Column:
    names = F.array(*(F.lit(k) for k in KINDS))
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", F.element_at(names, x.kind + 1), x.s.cast("string"), x.e.cast("string"))), ",")


def op6_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    found = detect(docs, train(docs))
    counts = [F.expr(f"cast(size(filter(base, b -> b.kind = {k})) as long)").alias(f"n_{name}") for k, name in enumerate(KINDS)]
    return found.select("doc_id", *counts, F.sha2(spans_text(F.col("base")), 256).alias("base_sha256"), spans_text(F.sort_array(F.concat("base", "added"))).alias("spans"), F.size("added").cast("long").alias("n_added"))
