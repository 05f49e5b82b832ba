"""Personal data: overlapping candidate spans, boosted trees, calibrated thresholds; SQL functions only.

Generators with high recall propose spans. Four base kinds (email, ip, card, phone) have fixed rules
and always stay when they pass them. Looser generators propose further numbers, spelt-out addresses
and secrets; a gradient-boosted ensemble of depth-two trees over format and context features scores
each, and a threshold for each kind, set for a wanted precision on held-out generated examples,
selects. The trees become one SQL expression. Training data are made from a declared grammar of
formats and contexts (no real data), run through the same SQL features, and reach the driver as
counts of distinct feature vectors, of which there are few whatever the corpus.

Null is the empty text: no spans. Positions are code points, end exclusive. Spans the model adds
never overlap a base span. Repeated rows get equal answers; extra columns stay untouched.

Patterns are written so that no start is tried twice in a run and no group recurses: a text of any
length costs time in proportion to it.
"""

from __future__ import annotations

import itertools
import math
import random

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

# The base kinds in their listed order, and their patterns (possessive forms of the contract's).
MAIL_CHARS = "A-Za-z0-9._%+-"
BASE = {
    "email": rf"(?:\G|(?<![{MAIL_CHARS}]))[{MAIL_CHARS}]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[ -]?[0-9])++",
    "phone": r"\+[0-9][ ().0-9-]+[0-9]",
}
# What a text must hold for a match that passes the rules; cheap to look for.
NEEDS = {
    "email": r"@[A-Za-z0-9-]+\.[A-Za-z0-9-]",
    "ip": r"[0-9]\.[0-9]+\.[0-9]+\.[0-9]",
    "card": r"(?:[0-9][ -]?){13}[0-9]",
    "phone": r"\+[0-9][ ().0-9-]+[0-9]",
    "number": r"[0-9][ .-][0-9]",
    "spelt": r"[ (\[]dot[)\] ]",
    "secret": r"[denty][=:]|AKIA[0-9A-Z]|[0-9a-f]{32}",
}
# Generators of further candidates.
MORE = {
    "number": r"(?<![A-Za-z0-9_])(?:\([0-9]{3}\) ?)?[0-9]{2,4}(?:[ .-][0-9]{2,4}){1,3}+(?![A-Za-z0-9_])",
    "spelt": rf"(?<![{MAIL_CHARS}])[A-Za-z0-9._%+-]{{2,64}}+ ?[ (\[]at[)\] ] ?[A-Za-z0-9-]{{2,63}}+ ?[ (\[]dot[)\] ] ?[a-z]{{2,6}}(?![A-Za-z])",
    "secret": r"(?<![A-Za-z0-9_])(?:(?:password|passwd|token|secret|api_key|key)[=:] ?[^ \n\"',;]{6,80}+|AKIA[0-9A-Z]{16}+|[0-9a-f]{32,64}+)(?![A-Za-z0-9_])",
}
KINDS = [*BASE, *MORE]


def _marked(text: str, pattern: str, needs: str) -> Column:
    """The text cut at the matches: outside, match, outside, ..."""
    cut = F.split(F.regexp_replace(F.col(text), F.lit(pattern), F.lit("\x01$0\x02")), "[\x01\x02]", -1)
    return F.when(F.col(text).rlike(needs), cut).otherwise(F.array(F.col(text)))


def _spans(df: DataFrame, kind: str, pattern: str) -> DataFrame:
    """Adds column c_<kind>: array of (start, end, value, before, after)."""
    p, n, b = f"p_{kind}", f"n_{kind}", f"b_{kind}"
    df = df.withColumn(p, _marked("safe", pattern, NEEDS[kind]))
    df = df.withColumn(n, F.expr(f"transform({p}, x -> length(x))"))
    # sums of 256 pieces each keep the positions of many matches cheap
    df = df.withColumn(b, F.expr(f"transform(sequence(1, size({n}), 256), i -> aggregate(slice({n}, i, 256), 0, (a, x) -> a + x))"))
    at = (
        f"aggregate(slice({b}, 1, i div 256), 0, (a, x) -> a + x)"
        f" + aggregate(slice({n}, (i div 256) * 256 + 1, i % 256), 0, (a, x) -> a + x)"
    )
    return df.withColumn(
        f"c_{kind}",
        F.expr(
            f"""case when size({p}) < 3 then cast(array() as array<struct<start:int,end:int,value:string,before:string,after:string>>)
            else transform(transform(sequence(1, size({p}) - 2, 2), i -> named_struct('i', i, 'at', {at})),
              s -> named_struct('start', s.at, 'end', s.at + {n}[s.i], 'value', {p}[s.i],
                   'before', lower(right({p}[s.i - 1], 24)), 'after', left({p}[s.i + 1], 1))) end"""
        ),
    ).drop(p, n, b)


_DIGITS = "regexp_replace(x.value, '[^0-9]', '')"
RULES = {
    "email": "true",
    "ip": r"forall(split(x.value, '\\.'), d -> length(ltrim('0', d)) <= 2 or (length(ltrim('0', d)) = 3 and ltrim('0', d) <= '255'))",
    "card": f"length({_DIGITS}) between 14 and 19 and luhn_check({_DIGITS})",
    "phone": f"length({_DIGITS}) between 10 and 15",
}
# Format and context features of a candidate x, each true or false.
FEATURES = {
    "seven_digits": f"length({_DIGITS}) = 7",
    "nine_digits": f"length({_DIGITS}) = 9",
    "ten_digits": f"length({_DIGITS}) between 10 and 11",
    "few_digits": f"length({_DIGITS}) < 7",
    "area_code": r"x.value rlike '^\\(?[0-9]{3}\\)?[ .-]?[0-9]{3}[ .-][0-9]{4}$'",
    "local_form": "x.value rlike '^[0-9]{3}-[0-9]{4}$'",
    "social_form": "x.value rlike '^[0-9]{3}-[0-9]{2}-[0-9]{4}$'",
    "date_form": r"x.value rlike '^(19|20)[0-9]{2}[ .-][01]?[0-9][ .-][0-3]?[0-9]$|^[0-3]?[0-9][ .-][01]?[0-9][ .-](19|20)[0-9]{2}$'",
    "calls": "x.before rlike '(call|phone|tel|fax|mobile|cell|contact|dial|ring|text)[a-z]*[ .:#]*(us |me |at |on |is )*$'",
    "names_id": "x.before rlike '(ssn|social security|tax id|id no|passport)[a-z ]*[.:#]* *$'",
    "counts": "x.before rlike '(page|pages|version|part|room|chapter|section|from|between|score|isbn|no|lines?) *[.:#]* *$' or x.after rlike '[%$€]'",
    "has_dot_word": "x.value rlike '[ (\\\\[]dot[ )\\\\]]'",
    "bracketed": "x.value rlike '[(\\\\[](at|dot)[)\\\\]]'",
    "known_end": "x.value rlike '(com|org|net|edu|io|de|fr|es)$'",
    "assigns": "x.value rlike '^(password|passwd|token|secret|api_key|key)[=:]'",
    "cloud_key": "x.value rlike '^AKIA'",
    "mixed": "x.value rlike '[0-9]' and x.value rlike '[a-z]'",
    "hex": "x.value rlike '^[0-9a-f]{32,64}$'",
    "hash_context": "x.before rlike '(sha|md5|commit|hash|digest|checksum)[a-z0-9]*[ :=]*$'",
}


def _features(kind: str) -> str:
    return ", ".join(f"'{n}', ({e})" for n, e in FEATURES.items())


# --------------------------------------------------------------------------- training
def examples(seed: int = 11, each: int = 220) -> list[tuple[str, str, int, int]]:
    """(text, kind, label, fold) from a grammar of formats and contexts."""
    r = random.Random(seed)
    d = lambda n: "".join(r.choice("0123456789") for _ in range(n))
    w = lambda: "".join(r.choice("abcdefghinorstu") for _ in range(r.randint(3, 9)))
    hexa = lambda n: "".join(r.choice("0123456789abcdef") for _ in range(n))
    calls = ["call", "phone:", "tel.", "contact us at", "mobile", "fax:", "dial"]
    plain = ["and", w(), "with the", "of", "to"]
    counts = ["page", "version", "between", "section", "score", "isbn", "lines"]
    make = {
        ("number", 1): [
            lambda: f"{r.choice(calls + plain)} ({d(3)}) {d(3)}-{d(4)}",
            lambda: f"{r.choice(calls + plain)} {d(3)}-{d(3)}-{d(4)}",
            lambda: f"{r.choice(calls)} 555-{d(4)}",
            lambda: f"{r.choice(['ssn', 'ssn:', 'social security no.', 'tax id:'])} {d(3)}-{d(2)}-{d(4)}",
            lambda: f"{r.choice(plain)} {d(3)}-{d(2)}-{d(4)}",
        ],
        ("number", 0): [
            lambda: f"{r.choice(plain + counts)} {r.randint(1900, 2099)}-{r.randint(1, 12):02d}-{r.randint(1, 28):02d}",
            lambda: f"{r.choice(counts)} {d(3)}-{d(4)}",
            lambda: f"{r.choice(plain + counts)} {d(2)}-{d(2)}",
            lambda: f"{r.choice(plain + counts)} {d(4)} {d(4)}",
            lambda: f"{r.choice(plain + counts)} {d(3)} {d(3)}",
            lambda: f"{r.choice(plain)} {d(2)}.{d(2)}.{r.randint(1900, 2099)}",
            lambda: f"{r.choice(counts)} {d(2)}.{d(3)}.{d(2)}",
        ],
        ("spelt", 1): [
            lambda: f"{r.choice(plain)} {w()} (at) {w()} (dot) {r.choice(['com', 'org', 'net'])}",
            lambda: f"{r.choice(plain)} {w()} [at] {w()} [dot] {r.choice(['com', 'de', 'io'])}",
            lambda: f"{r.choice(plain)} {w()} at {w()} dot {r.choice(['com', 'org', 'fr'])}",
        ],
        ("spelt", 0): [
            lambda: f"{r.choice(plain)} {w()} at {w()} dot {r.choice(['matrix', 'plot', 'on', 'in'])}",
            lambda: f"{r.choice(plain)} {w()} at {w()} dot {r.choice(['s', 'ted', 'ty'])}",
        ],
        ("secret", 1): [
            lambda: f"{r.choice(plain)} password={hexa(12)}{r.randint(10, 99)}f",
            lambda: f"{r.choice(plain)} api_key: {hexa(8)}k7{hexa(8)}",
            lambda: f"{r.choice(plain)} AKIA{''.join(r.choice('ABCDEFGHJKLMNPQ234567') for _ in range(16))}",
            lambda: f"{r.choice(plain + ['token'])} {hexa(32)}",
        ],
        ("secret", 0): [
            lambda: f"{r.choice(['commit', 'sha256:', 'md5', 'digest'])} {hexa(40)}",
            lambda: f"{r.choice(plain)} key: {w()}{w()[:4]}",
            lambda: f"{r.choice(plain)} token: {w()}ing",
        ],
    }
    out = []
    for (kind, label), forms in make.items():
        for k in range(each * len(forms)):
            out.append((f"{w()} {w()} {forms[k % len(forms)]()} {w()} {w()}.", kind, label, k // len(forms) % 2))
    return out


def boost(rows: list[tuple[tuple[bool, ...], int, int]], rounds: int = 24, rate: float = 0.4) -> list[tuple]:
    """Depth-two trees on boolean vectors with (negative, positive) counts; logistic loss, Newton leaves."""
    width = len(rows[0][0]) if rows else 0
    score, trees = [0.0] * len(rows), []
    for _ in range(rounds):
        p = [1 / (1 + math.exp(-s)) for s in score]
        g = [pos - (neg + pos) * q for (_, neg, pos), q in zip(rows, p)]
        h = [(neg + pos) * q * (1 - q) for (_, neg, pos), q in zip(rows, p)]

        def best(idx):
            pick = None
            for f in range(width):
                a = [i for i in idx if rows[i][0][f]]
                gt, ht = sum(g[i] for i in idx), sum(h[i] for i in idx)
                ga, ha = sum(g[i] for i in a), sum(h[i] for i in a)
                gain = ga**2 / (ha + 1) + (gt - ga) ** 2 / (ht - ha + 1) - gt**2 / (ht + 1)
                if pick is None or gain > pick[0] + 1e-9:
                    pick = (gain, f)
            return pick[1]

        idx = list(range(len(rows)))
        root = best(idx)
        sides = [[i for i in idx if rows[i][0][root] is v] for v in (True, False)]
        nodes = []
        for side in sides:
            f = best(side) if side else root
            leaves = []
            for v in (True, False):
                mine = [i for i in side if rows[i][0][f] is v]
                leaf = rate * sum(g[i] for i in mine) / (sum(h[i] for i in mine) + 1)
                for i in mine:
                    score[i] += leaf
                leaves.append(leaf)
            nodes.append((f, *leaves))
        trees.append((root, *nodes))
    return trees


def tree_score(trees: list[tuple], x: tuple[bool, ...]) -> float:
    total = 0.0
    for root, yes, no in trees:
        f, a, b = yes if x[root] else no
        total += a if x[f] else b
    return total


def train(spark: SparkSession, precision: float = 0.97) -> dict:
    """Trees and the threshold of each kind, from generated examples."""
    df = spark.createDataFrame(examples(), "text string, kind string, label int, fold int")
    df = df.withColumn("safe", F.col("text"))
    counts = None
    for kind, pattern in MORE.items():
        one = _spans(df.where(F.col("kind") == kind), kind, pattern)
        one = one.select("kind", "label", "fold", F.explode(f"c_{kind}").alias("x")).selectExpr(
            "kind", "label", "fold", f"named_struct({_features(kind)}) as f"
        )
        counts = one if counts is None else counts.unionByName(one)
    rows = counts.groupBy("kind", "label", "fold", "f").count().collect()
    tally: dict = {0: {}, 1: {}}
    for r in rows:
        key = (r["kind"], tuple(bool(v) for v in r["f"]))
        tally[r["fold"]].setdefault(key, [0, 0])[r["label"]] += r["count"]
    kinds = list(MORE)
    vector = lambda key: (*[key[0] == k for k in kinds], *key[1])
    trees = boost([(vector(k), *v) for k, v in sorted(tally[0].items())])
    cuts = {}
    for kind in kinds:
        held = sorted(((tree_score(trees, vector(k)), *v) for k, v in tally[1].items() if k[0] == kind), reverse=True)
        neg = pos = 0
        cuts[kind] = float("inf")
        for _, same in itertools.groupby(held, key=lambda x: x[0]):
            for s, n, p in same:
                neg, pos = neg + n, pos + p
            if pos >= precision * (pos + neg):
                cuts[kind] = s - 1e-6  # sums in SQL may differ in the last digits
    return {"trees": trees, "cuts": cuts}


def _score_sql(model: dict, kind: str) -> str:
    """The ensemble as SQL over candidate x; tests of the kind are folded in."""
    names, kinds = list(FEATURES), list(MORE)

    def test(f):
        return ("true" if kinds[f] == kind else "false") if f < len(kinds) else f"f.{names[f - len(kinds)]}"

    def leaf(node):
        f, a, b = node
        return f"if({test(f)}, {a:.12f}D, {b:.12f}D)"

    trees = [f"if({test(r)}, {leaf(y)}, {leaf(n)})" for r, y, n in model["trees"]]
    total = " + ".join(trees)
    return f"aggregate(array(named_struct({_features(kind)})), 0D, (a, f) -> {total})"


# --------------------------------------------------------------------------- the operator
def find_pii(docs: DataFrame, model: dict | None = None, text_col: str = "text", out_col: str = "pii") -> DataFrame:
    """docs with the column out_col: array of (start, rank, kind, end), sorted; ranks follow KINDS.

    A column of docs that has that name already gives way. Null and empty texts have no spans.
    """
    model = model or train(docs.sparkSession)
    kept = docs.columns
    # the helper columns live in a struct of their own names, so no column of docs can clash
    df = docs.select(F.struct(*[F.col(f"`{c}`") for c in kept]).alias("__row")).withColumn(
        "safe", F.translate(F.coalesce(F.col(f"__row.`{text_col}`"), F.lit("")), "\x01\x02", "\x03\x03")
    )
    found = []
    for rank, (kind, pattern) in enumerate(BASE.items()):
        df = _spans(df, kind, pattern)
        df = df.withColumn(
            f"s_{kind}",
            F.expr(f"transform(filter(c_{kind}, x -> {RULES[kind]}), x -> named_struct('start', x.start, 'rank', {rank}, 'kind', '{kind}', 'end', x.end))"),
        ).drop(f"c_{kind}")
        found.append(f"s_{kind}")
    df = df.withColumn("base", F.array_sort(F.concat(*found))).drop(*found)
    more = []
    for rank, (kind, pattern) in enumerate(MORE.items(), len(BASE)):
        df = _spans(df, kind, pattern)
        cut = model["cuts"][kind]
        good = f"({_score_sql(model, kind)}) >= {cut:.12f}D" if math.isfinite(cut) else "false"
        df = df.withColumn(
            f"s_{kind}",
            F.expr(
                f"transform(filter(filter(c_{kind}, x -> not exists(base, b -> b.start < x.end and x.start < b.end)), x -> {good}),"
                f" x -> named_struct('start', x.start, 'rank', {rank}, 'kind', '{kind}', 'end', x.end))"
            ),
        ).drop(f"c_{kind}")
        more.append(f"s_{kind}")
    df = df.withColumn("pii", F.array_sort(F.concat("base", *more)))
    return df.select(*[F.col(f"__row.`{c}`").alias(c) for c in kept if c != out_col], F.col("pii").alias(out_col))


def joined(spans: Column) -> Column:
    """kind:start:end of spans, comma-joined."""
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))), ",")


def base_spans(spans: Column) -> Column:
    return F.filter(spans, lambda x: x["rank"] < len(BASE))


def redact(docs: DataFrame, model: dict | None = None, text_col: str = "text") -> DataFrame:
    """docs with every found span of the text replaced by its kind in brackets; overlapping spans become one."""
    spans = "__found_spans"
    done = find_pii(docs, model, text_col, spans)
    text = f"`{text_col}`"
    out = F.expr(
        f"""case when size({spans}) = 0 then {text} else
        aggregate({spans}, named_struct('at', 0, 'out', ''), (acc, s) -> case
            when s.start >= acc.at then named_struct('at', s.end, 'out',
                 concat(acc.out, substring({text}, acc.at + 1, s.start - acc.at), '[', upper(s.kind), ']'))
            else named_struct('at', greatest(acc.at, s.end), 'out', acc.out) end,
          acc -> concat(acc.out, substring({text}, acc.at + 1))) end"""
    )
    return done.withColumn(text_col, out).drop(spans)
