"""Personal data by weak supervision, with DataFrame functions only.

Base spans come from four fixed patterns and their checks, and always stay. Further candidates come from looser
patterns (phone numbers without a plus sign, spelled-out addresses, credentials in assignments). Each candidate, the base ones
too, gets a vote (yes, no, abstain) from five labelers: shape, gazetteer, context, boundary and length. Expectation
maximisation over the counts of equal vote patterns estimates each labeler's reliability and the share of true spans of
each kind; a logistic span classifier is then fitted to the posteriors. Candidates that it accepts, and that overlap no span kept
before them, are added.

Both scans are map-only; between them a few hundred pattern counts at most (kinds times 3 ** labelers) reach the driver. Java's
matcher would recurse over repeated groups, so the patterns are written with possessive quantifiers and anchored at the begin of
a run, which gives the same leftmost matches in linear time and constant stack.

Defined results: null text is empty and has no spans; an empty table gives no rows and repeated rows one each; a span that two
kinds find is reported under both; other columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from typing import NamedTuple

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from motifloom.llm.common import documents

#: Order of kinds in results.
KINDS = ("email", "ip", "card", "phone", "secret")
YES, NO, ABSTAIN = 1, 2, 0
LABELERS = ("shape", "gazetteer", "context", "boundary", "length")
CONTEXT, RUN = 40, 256

# Gazetteers of the labelers.
TOP_LEVEL = "com org net edu gov mil int info biz io dev app eu uk us ca au de fr es it nl be ch at pl pt br mx ar in cn jp ru se no dk fi ie nz za"
COUNTRY_CODES = "1 7 20 27 30 31 32 33 34 36 39 40 41 43 44 45 46 47 48 49 51 52 54 55 56 57 60 61 62 63 64 65 66 81 82 84 86 90 91"
CUES = "mail|contact|write|tel|phone|call|fax|mobile|card|visa|master|credit|ip|host|server|address|password|passwd|pwd|token|secret|key|courriel|appel|correo|anruf|karte|carte|tarjeta"


class Finder(NamedTuple):
    """A pattern for spans of one kind; ``guard`` is a cheap test that any text with a match passes."""

    kind: str
    pattern: str
    guard: Callable[[Column], Column]
    check: Callable[[Column], Column] | None = None


def digits(body: Column) -> Column:
    return F.regexp_replace(body, "[^0-9]", "")


def luhn(number: Column) -> Column:
    """Whether the digits' check sum holds."""
    places = F.sequence(F.lit(1), F.length(number))

    def value(i):
        d = F.substring(number, i, F.lit(1)).cast("int")
        doubled = F.when(d > 4, 2 * d - 9).otherwise(2 * d)
        return F.when((F.length(number) - i) % 2 == 1, doubled).otherwise(d)

    return F.aggregate(places, F.lit(0), lambda total, i: total + value(i)) % 10 == 0


def between(value: Column, low: int, high: int) -> Column:
    return (value >= low) & (value <= high)


def is_card(body: Column) -> Column:
    number = digits(body)
    return F.when(between(F.length(number), 14, 19), luhn(number)).otherwise(False)


def is_ip(body: Column) -> Column:
    return F.forall(F.split(body, r"\."), lambda p: (F.length(F.ltrim(p, F.lit("0"))) <= 3) & (F.coalesce(F.ltrim(p, F.lit("0")).try_cast("int"), F.lit(0)) <= 255))


def is_phone(body: Column) -> Column:
    return between(F.length(digits(body)), 10, 15)


HAS_DIGIT = lambda t: t.rlike("[0-9]")
BASE = (
    Finder("email", r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++", lambda t: t.contains("@")),
    Finder("ip", r"(?:\G|(?<![0-9]))[0-9]++(?:\.[0-9]++)(?:\.[0-9]++)(?:\.[0-9]++)", lambda t: t.rlike(r"[0-9]\.[0-9]"), is_ip),
    Finder("card", r"[0-9](?:[\x20-]?[0-9])++", lambda t: t.rlike(r"[0-9][\x20-]?[0-9][\x20-]?[0-9]"), is_card),
    Finder("phone", r"\+[0-9][\x20().0-9-]+[0-9]", lambda t: t.rlike(r"\+[0-9]"), is_phone),
)
#: A credential's pattern begins at its value: the name before it is looked at, not taken.
LOOSE = (
    Finder("email", r"(?<![\w.])[A-Za-z0-9._-]{2,64}\s?(?:\(at\)|\[at\]|\{at\})\s?[A-Za-z0-9-]{1,64}(?:\s?(?:\(dot\)|\[dot\]|\{dot\}|\.)\s?[A-Za-z0-9-]{1,64}){1,4}", lambda t: t.rlike(r"[(\[{]at[)\]}]")),
    Finder("phone", r"(?<![0-9+.-])(?:\([0-9]{3}\)\x20?|[0-9]{3}[.\x20-])[0-9]{3}[.\x20-][0-9]{4}(?![0-9])", lambda t: t.rlike(r"[0-9]{3}[.\x20-][0-9]{4}")),
    Finder("secret", r"(?<=(?:password|passwd|pwd|token|secret|api_key|apikey)\x20{0,2}[=:]\x20{0,2}\"{0,1})[A-Za-z0-9_/+-]{8,256}", lambda t: t.rlike("(?:password|passwd|pwd|token|secret|api_key|apikey)\x20{0,2}[=:]")),
)
SPAN = "array<struct<kind:string,start:int,stop:int,body:string,before:string>>"


def matches(text: Column, finder: Finder) -> Column:
    """Spans of all leftmost matches, in code points. What lies between matches gives their places."""
    found = F.arrays_zip(F.split(text, finder.pattern, -1).alias("gap"), F.regexp_extract_all(text, F.lit(finder.pattern), F.lit(0)).alias("body"))

    def placed(held):
        sizes = F.transform(held, lambda x: F.struct(F.length(x["gap"]).alias("gap"), F.coalesce(F.length(x["body"]), F.lit(0)).alias("body")))
        return F.transform(F.arrays_zip(held.alias("x"), running(sizes).alias("at")), lambda p: F.struct(
            F.lit(finder.kind).alias("kind"), p["at"].alias("start"), (p["at"] + F.length(p["x"]["body"])).alias("stop"), p["x"]["body"].alias("body"), F.right(p["x"]["gap"], F.lit(CONTEXT)).alias("before")))

    spans = F.filter(once(found, placed), lambda s: s["body"].isNotNull())
    if finder.check is not None:
        spans = F.filter(spans, lambda s: finder.check(s["body"]))
    return F.when(finder.guard(text), spans).otherwise(F.array().cast(SPAN))


def once(value: Column, use: Callable[[Column], Column]) -> Column:
    """``use`` of a value that is computed once: as a lambda's variable it is not computed again inside other lambdas."""
    return F.transform(F.array(value), use)[0]


def running(sizes: Column) -> Column:
    """Where each body begins: the sizes of all gaps and bodies before it, its own gap included.

    Places are summed in blocks of ``RUN`` and the blocks' sums after, so that an array of n is copied n / RUN times and not n times."""
    none = F.struct(F.lit(0).alias("at"), F.array().cast("array<int>").alias("out"))

    def blocks(held):
        def block(k):
            return F.aggregate(F.slice(held, k * RUN + 1, RUN), none, lambda s, x: F.struct(
                (s["at"] + x["gap"] + x["body"]).alias("at"), F.array_append(s["out"], s["at"] + x["gap"]).alias("out")))

        return F.transform(F.sequence(F.lit(0), F.greatest(F.ceil(F.size(held) / RUN).cast("int") - 1, F.lit(0))), block)

    def put_together(done):
        before = F.aggregate(done, none, lambda s, x: F.struct((s["at"] + x["at"]).alias("at"), F.array_append(s["out"], s["at"]).alias("out")))["out"]
        return F.flatten(F.transform(F.arrays_zip(done.alias("d"), before.alias("b")), lambda p: F.transform(p["d"]["out"], lambda v: v + p["b"])))

    return once(once(sizes, blocks), put_together)


def one_of(value: Column, names: str) -> Column:
    return value.isin(*names.split())


def by_kind(kind: Column, cases: dict[str, Column], otherwise: Column) -> Column:
    out = otherwise
    for name, case in cases.items():
        out = F.when(kind == name, case).otherwise(out)
    return out


def vote(yes: Column, otherwise: int = NO) -> Column:
    return F.when(yes, YES).otherwise(otherwise)


def votes(span: Column) -> list[Column]:
    """The labelers' votes on a span, in the order of LABELERS."""
    kind, body, before = span["kind"], span["body"], span["before"]
    number, size = digits(body), F.length(body)
    shape = by_kind(
        kind,
        {
            "email": vote(body.rlike(r"^[A-Za-z0-9][A-Za-z0-9._%+-]*@[A-Za-z0-9.-]+\.[A-Za-z]{2,24}$") | body.rlike(r"(?:\(at\)|\[at\]|\{at\})")),
            "ip": vote(~body.rlike(r"(?:^|\.)0[0-9]")),
            "card": vote(body.rlike("^[3-6]")),
            "phone": vote(between(F.length(number), 10, 13)),
            "secret": vote(body.rlike("[0-9]") & body.rlike("[A-Za-z]")),
        },
        F.lit(ABSTAIN),
    )
    prefix = F.regexp_extract(body, r"^\+([0-9]{1,3})", 1)
    gazetteer = by_kind(
        kind,
        {
            "email": vote(one_of(F.lower(F.regexp_extract(body, r"([A-Za-z]+)$", 1)), TOP_LEVEL), ABSTAIN),
            "ip": vote(~body.rlike(r"^(?:0|127|255)\."), NO),
            "card": vote(body.rlike("^(?:4|5[1-5]|2[2-7]|3[47]|6(?:011|5))"), NO),
            "phone": vote(one_of(F.substring(prefix, 1, 1), COUNTRY_CODES) | one_of(F.substring(prefix, 1, 2), COUNTRY_CODES), ABSTAIN),
            "secret": vote(~body.rlike("^[A-Za-z]+$"), NO),
        },
        F.lit(ABSTAIN),
    )
    context = vote(F.lower(before).rlike(CUES), ABSTAIN)
    boundary = F.when(F.length(before) == 0, ABSTAIN).otherwise(vote(before.rlike(r"[\s(\[\"'=:,;<]$")))
    length = by_kind(
        kind,
        {"email": vote(between(size, 6, 120)), "ip": vote(between(size, 7, 15)), "card": vote(between(F.length(number), 14, 19)), "phone": vote(between(size, 10, 24)), "secret": vote(between(size, 12, 128))},
        F.lit(ABSTAIN),
    )
    return [shape, gazetteer, context, boundary, length]


class Classifier(NamedTuple):
    """Weights of (kind) and of (labeler, vote); reliabilities as estimated: labeler -> class -> vote -> share."""

    kinds: dict[str, float]
    weights: dict[tuple[int, int], float]
    reliability: list[list[list[float]]]

    def logit(self, span: Column) -> Column:
        out = by_kind(span["kind"], {k: F.lit(w) for k, w in self.kinds.items()}, F.lit(-1.0))
        for i, v in enumerate(votes(span)):
            out = out + F.when(v == YES, self.weights.get((i, YES), 0.0)).when(v == NO, self.weights.get((i, NO), 0.0)).otherwise(0.0)
        return out


def estimate(patterns: list[tuple[str, tuple[int, ...], int]], rounds: int = 50, steps: int = 400) -> Classifier | None:
    """EM over (kind, votes, count), then a logistic fit to its posteriors."""
    if not patterns:
        return None
    n_labelers = len(patterns[0][1])
    posterior = []
    for _, vs, _ in patterns:
        yes, no = vs.count(YES), vs.count(NO)
        posterior.append((yes + 1) / (yes + no + 2) if yes + no else 0.5)
    kinds = sorted({k for k, _, _ in patterns})
    reliability: list = []
    for _ in range(rounds):
        prior = {k: (sum(p * n for p, (kk, _, n) in zip(posterior, patterns) if kk == k) + 1) / (sum(n for kk, _, n in patterns if kk == k) + 2) for k in kinds}
        reliability = [[[1.0 + 2.0 * (v == (NO, YES)[c]) for v in range(3)] for c in range(2)] for _ in range(n_labelers)]  # a weak belief that labelers tend to be right
        for p, (_, vs, n) in zip(posterior, patterns):
            for i, v in enumerate(vs):
                reliability[i][1][v] += p * n
                reliability[i][0][v] += (1 - p) * n
        reliability = [[[x / sum(row) for x in row] for row in labeler] for labeler in reliability]
        posterior = []
        for k, vs, _ in patterns:
            logit = math.log(prior[k] / (1 - prior[k])) + sum(math.log(reliability[i][1][v] / reliability[i][0][v]) for i, v in enumerate(vs) if v != ABSTAIN)
            posterior.append(1 / (1 + math.exp(-max(-30.0, min(30.0, logit)))))
    weights = {(i, v): 0.0 for i in range(n_labelers) for v in (YES, NO)}
    bias, total = {k: 0.0 for k in kinds}, float(sum(n for _, _, n in patterns))
    for _ in range(steps):
        step, shift = dict.fromkeys(weights, 0.0), dict.fromkeys(bias, 0.0)
        for p, (k, vs, n) in zip(posterior, patterns):
            z = bias[k] + sum(weights[i, v] for i, v in enumerate(vs) if v != ABSTAIN)
            error = (p - 1 / (1 + math.exp(-max(-30.0, min(30.0, z))))) * n / total
            shift[k] += error
            for i, v in enumerate(vs):
                if v != ABSTAIN:
                    step[i, v] += error
        weights = {x: w + 2.0 * (step[x] - 0.001 * w) for x, w in weights.items()}
        bias = {x: w + 2.0 * (shift[x] - 0.001 * w) for x, w in bias.items()}
    return Classifier(bias, weights, reliability)


def candidates(text: Column) -> tuple[Column, Column]:
    """(base spans, loose spans) of a text."""
    return tuple(F.flatten(F.array(*[matches(text, f) for f in finders])) for finders in (BASE, LOOSE))


def learn(docs: DataFrame) -> Classifier | None:
    """The classifier from all candidates of ``docs``."""
    base, loose = candidates(F.coalesce("text", F.lit("")))
    spans = docs.select(F.explode(F.concat(base, loose)).alias("s"))
    counted = spans.select(F.col("s.kind").alias("kind"), F.array(*votes(F.col("s"))).alias("votes")).groupBy("kind", "votes").agg(F.count(F.lit(1)).alias("n"))
    return estimate(sorted((r.kind, tuple(r.votes), r.n) for r in counted.collect()))


def rank(kind: Column) -> Column:
    return F.array_position(F.array(*[F.lit(k) for k in KINDS]), kind)


def described(spans: Column) -> Column:
    """kind:start:end of the spans by start, then kind, comma-joined."""
    ordered = F.array_sort(F.transform(spans, lambda s: F.struct(s["start"].alias("start"), rank(s["kind"]).alias("rank"), s["stop"].alias("stop"), s["kind"].alias("kind"))))
    return F.array_join(F.transform(ordered, lambda s: F.concat_ws(":", s["kind"], s["start"], s["stop"])), ",")


def find(docs: DataFrame, classifier: Classifier | None) -> DataFrame:
    """``docs`` with base_spans and all_spans (arrays of kind, start, stop, body), which replace input columns of these names."""
    base, loose = candidates(F.coalesce("text", F.lit("")))
    found = docs.withColumn("base_spans", base)
    if classifier is None:
        return found.withColumn("all_spans", F.col("base_spans"))
    accepted = F.filter(loose, lambda s: classifier.logit(s) > 0)

    def add(kept, s):
        return F.when(F.exists(kept, lambda o: (o["start"] < s["stop"]) & (s["start"] < o["stop"])), kept).otherwise(F.array_append(kept, s))

    return found.withColumn("all_spans", F.aggregate(accepted, F.col("base_spans"), add))


def report(docs: DataFrame, classifier: Classifier | None) -> DataFrame:
    """One row per document: counts of base spans by kind, digest of the base spans, all spans."""
    counts = [F.size(F.filter(F.col("base_spans.kind"), lambda kind: kind == F.lit(wanted))).cast("long").alias(f"n_{wanted}") for wanted in KINDS[:4]]
    found = find(docs.select("doc_id", "text"), classifier)
    return found.select("doc_id", *counts, F.sha2(described(F.col("base_spans")), 256).alias("base_sha256"), described(F.col("all_spans")).alias("spans"), F.size("all_spans").cast("long").alias("n_spans"))


def op8_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    return report(docs, learn(docs))
