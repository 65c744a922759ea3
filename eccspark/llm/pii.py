"""Personal data by weak supervision.  DataFrame functions only on the executors.

Patterns propose candidate spans.  Four labelers vote on each (yes, no or abstain): a strict pattern, a gazetteer, the
words before the span, and words that speak against it.  Expectation-maximisation over the counts of vote patterns
estimates how reliable each labeler is for each kind, and the resulting soft labels train a logistic span classifier
on votes and shape.  Counts by pattern are all that reaches the driver: their number is bounded by the product of the
votes' and features' values, not by the data.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import documents, pick, written

# Kinds in the order in which spans at one place are listed; the first four are the base kinds.
KINDS = ["email", "ip", "card", "phone", "secret", "account", "name"]
BASE_KINDS = 4
# Gazetteers.
TLDS = "com org net edu gov mil int info biz io co uk de fr es it nl eu us ca au jp cn in br ch at be se no dk fi pl ru".split()
GIVEN = "James Mary John Patricia Robert Jennifer Michael Linda David Elizabeth William Barbara Richard Susan Joseph Jessica Thomas Sarah Charles Karen Anna Peter Hans Klaus Jean Pierre Marie Carlos Maria Juan Ana Luis".split()
TITLES = "Mr Mrs Ms Dr Prof Herr Frau Monsieur Madame".split()
CALLING = "1 7 20 27 30 31 32 33 34 39 40 41 43 44 45 46 47 48 49 51 52 54 55 61 62 64 65 66 81 82 86 90 91".split()
SECRET_PREFIXES = ["AKIA", "ASIA", "ghp_", "gho_", "sk-", "xoxb-", "xoxp-", "glpat-", "AIza", "eyJ"]
# Words that speak for each kind, and against any.
CONTEXT = ["mail|contact|write to", "host|server|address|addr|ip|login", "card|visa|credit|payment|pay", "phone|tel|call|fax|mobile", "token|key|secret|passw|credential|auth|bearer", "account|iban|ssn|passport|id number|kontonummer|compte", "name|dear|signed|sincerely|contact"]
AGAINST = "version|release|isbn|order|invoice|page|commit|checksum|sha1|sha256|md5"

OCTET = "0*(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[0-9]?[0-9])"
#: Candidate patterns.  Where a pattern begins with a run, a look-behind (or the end of the last match) stops retries
#: inside the run, which changes no leftmost match but keeps long runs linear.
PATTERNS = [
    r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}",
    r"(?<![0-9])[0-9](?:[\x20-]?[0-9]){13,}+",
    r"\+[0-9][\x20().0-9-]+[0-9]",
    r"(?<![A-Za-z0-9_+/-])(?=[A-Za-z_+/-]*+[0-9])(?=[0-9_+/-]*+[A-Za-z])[A-Za-z0-9_+/-]{24,}+",
    r"(?<![0-9A-Za-z.+-])[0-9]{7,19}+(?![0-9A-Za-z])",
    rf"\b(?:(?:{'|'.join(TITLES)})\.? (?:[A-Z][a-z]+ )?|(?:{'|'.join(GIVEN)}) )[A-Z][a-z]+",
]
#: A cheap test that every text with a candidate passes.
GATES = ["@", ".", None, "+", None, None, None]

YES, NO, ABSTAIN = 1, 0, 2
LABELERS = ("pattern", "gazetteer", "context", "against")
#: Values of each shape feature: length, left neighbour, share of digits, assignment sign before.
SHAPES = {"length": 6, "left": 3, "digits": 4, "assigned": 2}


def _digits(x: Column) -> Column:
    return F.regexp_replace(x, "[^0-9]", "")


def luhn(digits: Column) -> Column:
    """Whether the checksum of a string of digits holds."""
    n = F.length(digits)
    one = lambda i: F.substring(digits, i, F.lit(1)).cast("int")
    twice = lambda d: F.when(d > 4, d * 2 - 9).otherwise(d * 2)
    total = F.aggregate(F.sequence(F.lit(1), n), F.lit(0), lambda s, i: s + F.when((n - i) % 2 == 1, twice(one(i))).otherwise(one(i)))
    return F.coalesce((n > 0) & (total % 10 == 0), F.lit(False))


def _valid(kind: int, match: Column) -> Column:
    n = F.length(_digits(match))
    if kind == 1:
        return match.rlike(rf"^(?:{OCTET}\.){{3}}{OCTET}$")
    if kind == 2:
        return n.between(14, 19) & luhn(_digits(match))
    if kind == 3:
        return n.between(10, 15)
    return F.lit(True)


def _vote(yes: Column | None = None, no: Column | None = None) -> Column:
    out = F.lit(ABSTAIN)
    if no is not None:
        out = F.when(no, F.lit(NO)).otherwise(out)
    if yes is not None:
        out = F.when(yes, F.lit(YES)).otherwise(out)
    return out


def _votes(kind: int, match: Column, before: Column) -> list[Column]:
    context = before.rlike(rf"(?i)\b(?:{CONTEXT[kind]})")
    strict = [
        lambda m: _vote(yes=m.rlike(r"^[A-Za-z0-9]"), no=m.rlike(r"^[._%+-]")),
        lambda m: _vote(yes=m.rlike(r"^(?:[1-9]|[1-9][0-9]|1[0-9][0-9]|2[01][0-9]|22[0-3])(?:\.(?:0|[1-9][0-9]{0,2})){3}$"), no=m.rlike(r"(?:^|\.)0[0-9]")),
        lambda m: _vote(yes=m.rlike(r"^[0-9]+$|^[0-9]{4}(?:[ -][0-9]{4}){3}$")),
        lambda m: _vote(yes=m.rlike(r"[ ().-]")),
        lambda m: _vote(yes=m.rlike(r"^[0-9a-f]{32}$|^[0-9a-f]{40}$|^[0-9a-f]{64}$|[a-z].*[A-Z].*[0-9]|[0-9].*[A-Z].*[a-z]"), no=m.rlike(r"[_/-][a-z]+[_/-][a-z]+[_/-]")),
        lambda m: _vote(yes=m.rlike(r"^[0-9]{8,12}$")),
        lambda m: _vote(yes=m.rlike(r" [A-Z][a-z]+$")),
    ][kind](match)
    known = [
        lambda m: _vote(yes=m.rlike(rf"(?i)\.(?:{'|'.join(TLDS)})$"), no=~m.rlike(r"\.[A-Za-z]+$")),
        lambda m: _vote(no=m.rlike(r"^(?:0|127|255)\.")),
        lambda m: _vote(yes=m.rlike(r"^(?:4|5[1-5]|2[2-7]|3[47]|6011|65|35)"), no=m.rlike(r"^[01]")),
        lambda m: _vote(yes=m.rlike(rf"^\+(?:{'|'.join(CALLING)})")),
        lambda m: _vote(yes=m.rlike("^(?:" + "|".join(SECRET_PREFIXES) + ")")),
        lambda m: _vote(no=m.rlike(r"^(?:19|20)[0-9]{6}$")),
        lambda m: _vote(yes=m.rlike(rf"\b(?:{'|'.join(GIVEN)})\b")),
    ][kind](match)
    # A bare number or a name says little by itself: without a word for it the context labeler votes no.
    near = _vote(yes=context, no=~context) if KINDS[kind] == "account" else _vote(yes=context)
    return [strict, known, near, _vote(no=before.rlike(rf"(?i)\b(?:{AGAINST})[\s:#.=v]*$"))]


def _shape(match: Column, before: Column) -> list[Column]:
    n = F.length(match)
    length = F.when(n < 8, 0).when(n < 12, 1).when(n < 16, 2).when(n < 24, 3).when(n < 40, 4).otherwise(5)
    left = F.when(before.rlike(r"(?:^|\s)$"), 0).when(before.rlike(r"[A-Za-z0-9]$"), 2).otherwise(1)
    share = F.least(F.lit(3), F.floor(F.length(_digits(match)) * 4 / n)).cast("int")
    return [length, left, share, before.rlike(r"[=:]\s*[\"']?$").cast("int")]


def _candidates_of(text: Column, kind: int) -> Column:
    pattern, gate = PATTERNS[kind], GATES[kind]
    hits = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    pairs = F.zip_with(hits, F.split(text, pattern, -1), lambda h, g: F.struct(h.alias("h"), F.length(g).alias("g")))
    pairs = F.filter(pairs, lambda p: p["h"].isNotNull())

    def place(s: Column, p: Column) -> Column:
        start = s["at"] + p["g"]
        end = start + F.length(p["h"])
        return F.struct(end.alias("at"), F.concat(s["all"], F.array(F.struct(start.alias("start"), end.alias("end"), p["h"].alias("m")))).alias("all"))

    def described(x: Column) -> Column:
        near = F.substring(text, F.greatest(x["start"] - 31, F.lit(1)), F.least(x["start"], F.lit(32)))
        return F.struct(x["start"].alias("start"), F.lit(kind).alias("kind"), x["end"].alias("end"), F.array(*_votes(kind, x["m"], near)).alias("votes"), F.array(*_shape(x["m"], near)).alias("shape"))

    empty = F.array().cast("array<struct<start:int,end:int,m:string>>")
    placed = F.aggregate(pairs, F.struct(F.lit(0).alias("at"), empty.alias("all")), place, lambda s: s["all"])
    here = F.transform(F.filter(placed, lambda x: _valid(kind, x["m"])), described)
    some = text.rlike(pattern) if gate is None else F.contains(text, F.lit(gate)) & text.rlike(pattern)
    return F.when(some, here).otherwise(F.array().cast("array<struct<start:int,kind:int,end:int,votes:array<int>,shape:array<int>>>"))


def candidates(text: Column) -> Column:
    """Array of (start, kind, end, votes array, shape array) by start, then kind; base kinds only if valid.

    regexp_extract_all gives the matches and split the text between them; their lengths add up to the places.
    """
    return F.array_sort(F.concat(*[_candidates_of(text, kind) for kind in range(len(KINDS))]))


def fit_labelers(counts: dict[tuple[int, tuple[int, ...]], int], rounds: int = 50) -> dict[tuple[int, tuple[int, ...]], float]:
    """Expectation-maximisation for each kind: from counts of vote patterns to the chance that each is personal data.

    A labeler has a probability of each vote given the truth; votes are independent given it.  It starts from the
    share of yes among the votes cast.
    """
    out: dict[tuple[int, tuple[int, ...]], float] = {}
    for kind in {k for k, _ in counts}:
        own = {v: n for (k, v), n in counts.items() if k == kind}
        p = {v: (1 + v.count(YES)) / (2 + v.count(YES) + v.count(NO)) for v in own}
        for _ in range(rounds):
            n_yes = sum(n * p[v] for v, n in own.items())
            n_all = sum(own.values())
            prior = (n_yes + 1) / (n_all + 2)
            rates = []  # for each labeler and vote: given personal, given not; the prior counts lean to honest votes
            for i in range(len(LABELERS)):
                lean = {YES: (2.0, 1.0), NO: (1.0, 2.0), ABSTAIN: (1.0, 1.0)}
                a = {x: lean[x][0] + sum(n * p[v] for v, n in own.items() if v[i] == x) for x in lean}
                b = {x: lean[x][1] + sum(n * (1 - p[v]) for v, n in own.items() if v[i] == x) for x in lean}
                rates.append({x: (a[x] / sum(a.values()), b[x] / sum(b.values())) for x in lean})
            for v in own:
                odds = math.log(prior / (1 - prior)) + sum(math.log(rates[i][x][0] / rates[i][x][1]) for i, x in enumerate(v))
                p[v] = 1 / (1 + math.exp(-max(-30.0, min(30.0, odds))))
        out |= {(kind, v): x for v, x in p.items()}
    return out


def features(kind: int, votes: tuple[int, ...], shape: tuple[int, ...]) -> list[int]:
    """Indices of the weights that are on: kind, each labeler's vote, each shape value."""
    at, out = len(KINDS), [kind]
    for v in votes:
        out.append(at + v)
        at += 3
    for v, size in zip(shape, SHAPES.values(), strict=True):
        out.append(at + v)
        at += size
    return out


N_WEIGHTS = len(KINDS) + 3 * len(LABELERS) + sum(SHAPES.values())


def fit_classifier(rows: list[tuple[int, tuple[int, ...], tuple[int, ...], int]], soft: dict, rounds: int = 300) -> list[float]:
    """Logistic regression on soft labels, over counted (kind, votes, shape, n)."""
    w = [0.0] * N_WEIGHTS
    total = sum(r[3] for r in rows) or 1
    on = [(features(k, v, s), soft[k, v], n / total) for k, v, s, n in rows]
    square = [1e-8] * N_WEIGHTS
    for _ in range(rounds):
        grad = [-1e-4 * x for x in w]
        for at, y, n in on:
            p = 1 / (1 + math.exp(-max(-30.0, min(30.0, sum(w[i] for i in at)))))
            for i in at:
                grad[i] += n * (y - p)
        for i, g in enumerate(grad):
            square[i] += g * g
            w[i] += 0.5 * g / math.sqrt(square[i])
    return w


def find_personal_data(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of docs: doc_id, base (array of kind, start, end), all (the same with the method's spans).

    Spans count code points, end exclusive, by start and then kind.  Base spans always stay; a candidate of another kind
    stays if it overlaps no base span and the classifier gives it one half or more.  Null counts as empty text and has no span.
    Null ids and repeated rows come back as they are; other columns are not read; an empty table gives an empty result.
    """
    return _spans(pick(docs, id_col, text_col), ["doc_id"])


def _spans(rows: DataFrame, keep: list[str]) -> DataFrame:
    """The columns ``keep`` of rows, base and all, from its column text."""
    found = written(rows.select(*keep, candidates(F.col("text")).alias("cand")), "spans")
    each = found.where(F.size("cand") > 0).select(F.explode("cand").alias("c")).select("c.kind", "c.votes", "c.shape")
    counted = [(r["kind"], tuple(r["votes"]), tuple(r["shape"]), r["n"]) for r in each.groupBy("kind", "votes", "shape").agg(F.count(F.lit(1)).alias("n")).collect()]
    counted.sort()
    patterns: dict = {}
    for k, v, _, n in counted:
        patterns[k, v] = patterns.get((k, v), 0) + n
    weights = F.array(*[F.lit(float(x)) for x in fit_classifier(counted, fit_labelers(patterns))])
    offsets = [len(KINDS) + 3 * i for i in range(len(LABELERS))]
    starts = [len(KINDS) + 3 * len(LABELERS) + sum(list(SHAPES.values())[:i]) for i in range(len(SHAPES))]

    def score(c: Column) -> Column:
        terms = [F.get(weights, c["kind"])]
        terms += [F.get(weights, F.get(c["votes"], F.lit(i)) + F.lit(o)) for i, o in enumerate(offsets)]
        terms += [F.get(weights, F.get(c["shape"], F.lit(i)) + F.lit(o)) for i, o in enumerate(starts)]
        return sum(terms[1:], terms[0])

    base = F.filter("cand", lambda c: c["kind"] < BASE_KINDS)
    free = lambda c: ~F.exists(base, lambda b: (b["start"] < c["end"]) & (c["start"] < b["end"]))
    every = F.filter("cand", lambda c: (c["kind"] < BASE_KINDS) | (free(c) & (score(c) >= 0)))
    names = F.array(*[F.lit(k) for k in KINDS])
    tidy = lambda a: F.transform(a, lambda c: F.struct(F.get(names, c["kind"]).alias("kind"), c["start"].cast("long").alias("start"), c["end"].cast("long").alias("end")))
    return found.select(*keep, tidy(base).alias("base"), F.when(F.size("cand") > 0, tidy(every)).otherwise(tidy(base)).alias("all"))


def span_text(spans: str) -> Column:
    """kind:start:end of each, comma-joined."""
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def redact(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs with every span in its text replaced by its kind in angle brackets; null texts become empty.

    Where spans overlap, what an earlier one covers is not repeated.
    """
    quoted = [F.col(f"`{c}`") for c in docs.columns]
    # The row travels as one column, so that none of its names can clash.
    found = _spans(docs.select(F.coalesce(F.col(f"`{text_col}`").cast("string"), F.lit("")).alias("text"), F.struct(*quoted).alias("row")), ["text", "row"])
    text = F.col("text")
    upto = F.length(text)
    cut = F.aggregate(
        "all",
        F.struct(F.lit(0).cast("long").alias("at"), F.lit("").alias("out")),
        lambda s, x: F.struct(
            F.greatest(s["at"], x["end"]).alias("at"),
            F.when(x["start"] < s["at"], s["out"]).otherwise(F.concat(s["out"], F.substring(text, (s["at"] + 1).cast("int"), (x["start"] - s["at"]).cast("int")), F.lit("<"), x["kind"], F.lit(">"))).alias("out"),
        ),
        lambda s: F.concat(s["out"], F.substring(text, (s["at"] + 1).cast("int"), upto)),
    )
    clean = F.when(F.size("all") > 0, cut).otherwise(text)
    return found.select(*[clean.alias(c) if c == text_col else F.col("row").getField(c).alias(c) for c in docs.columns])


def op10_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find_personal_data(documents(spark, sf_dir))
    count = lambda k: F.size(F.filter("base", lambda s: s["kind"] == k)).cast("long").alias(f"n_{k}")
    return found.select("doc_id", *[count(k) for k in KINDS[:BASE_KINDS]], F.sha2(span_text("base"), 256).alias("base_sha256"), span_text("all").alias("spans"))
