"""Personal data by weak supervision, in DataFrame functions only.

Strict patterns give the base spans. Looser patterns propose candidates, on which labelers (regex,
checks, gazetteers, context before and around) vote. Expectation-maximisation over the counts of vote
patterns estimates each labeler's reliability and each pattern's posterior; a logistic span classifier
is fitted to the posteriors and decides which candidates are added. Base spans always stay.
"""

from __future__ import annotations

from collections.abc import Callable
from math import exp, log

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

KINDS = ("email", "ip", "card", "phone")

# The contract's patterns, with possessive repeats: what follows a repeat is never in its class, so the
# matches are the same and long runs are read once. \G: a match may begin where the last one ended.
BASE = {
    "email": r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
_WORD = r"\p{L}\p{N}._%+-"
LOOSE = {
    "email": rf"(?<![{_WORD}])[{_WORD}]++\x20?(?:@|\[at\]|\(at\))\x20?[\p{{L}}\p{{N}}-]++(?:(?:\.|\x20?(?:\[dot\]|\(dot\))\x20?)[\p{{L}}\p{{N}}-]++)++",
    "ip": r"(?<![0-9.])[0-9]{1,3}(?:(?:\.|\[\.\]|\x20\.\x20)[0-9]{1,3}){3}(?![0-9.])",
    "card": r"(?<![0-9])[0-9]{4}(?:[\x20. /-]{1,2}[0-9]{2,6}){2,4}(?![0-9])",
    "phone": r"(?<![0-9])(?:\+|00|\(0|0)[0-9](?:[\x20()./-]{0,2}[0-9]){6,16}(?![0-9])",
}
#: Gazetteers: last labels of domains, and calling codes.
DOMAINS = ("com", "org", "net", "edu", "gov", "info", "io", "eu", "uk", "de", "fr", "es", "it", "nl", "ch", "at", "ca", "us", "au", "jp")
CALLING = r"1|7|2[07]|3[0-46-9]|4[013-9]|5[1-8]|6[0-6]|8[1246]|9[0-58]"
NEAR = {
    "email": r"(?i)(mail|contact|write|kontakt|correo|courriel)",
    "ip": r"(?i)(\bip\b|host|server|address|adresse)",
    "card": r"(?i)(card|visa|credit|karte|carte|tarjeta)",
    "phone": r"(?i)(phone|tel|call|fax|mobile|anruf|llam)",
}
NOT_PERSONAL = r"(?i)(version|order|invoice|isbn|serial|build|ref|no|nr|id|doi)[\x20.:#=]*$"
BEFORE = 24
ACCEPT = 0.9
LABELERS = 5

Weights = dict[str, tuple[float, list[list[float]]]]


def _for(kind: str, f: Callable[[str, Column], Column]) -> Callable[[Column], Column]:
    return lambda x: f(kind, x)


def _digits(x: Column) -> Column:
    return F.regexp_replace(x, "[^0-9]", "")


def _luhn(x: Column) -> Column:
    d = _digits(x)

    def step(total: Column, i: Column) -> Column:
        v = F.substr(d, F.length(d) - i + 1, F.lit(1)).cast("int")
        return total + F.when(i % 2 == 0, 2 * v - F.when(v > 4, 9).otherwise(0)).otherwise(v)

    n = F.length(d)
    return F.when(n.between(12, 19), F.aggregate(F.sequence(F.lit(1), F.least(n, F.lit(19))), F.lit(0), step) % 10 == 0).otherwise(False)


def _octets(x: Column) -> Column:
    def small(part: Column) -> Column:
        bare = F.regexp_replace(part, "^0+", "")
        return F.when(F.length(bare) > 3, False).when(bare == "", True).otherwise(F.when(F.length(bare) <= 3, bare).otherwise("0").cast("int") <= 255)

    return F.forall(F.split(x, "[^0-9]+"), small)


def _sound(kind: str, x: Column) -> Column:
    """The checks that a match must pass."""
    if kind == "card":
        return _luhn(x)
    if kind == "ip":
        return _octets(x)
    if kind == "phone":
        return F.length(_digits(x)).between(9, 15)
    return F.lit(True)


def _scan(values: Column, join: Callable[[Column, Column], Column]) -> Column:
    """The running totals of an array under `join`, by doubling: as many passes as the size has bits."""

    def step(state: Column, _: Column) -> Column:
        one = F.transform(state["a"], lambda x, i: F.when(i >= state["d"], join(x, F.get(state["a"], i - state["d"]))).otherwise(x))
        return F.struct(one.alias("a"), (state["d"] * 2).alias("d"))

    passes = F.sequence(F.lit(1), F.length(F.bin(F.greatest(F.size(values), F.lit(2)).cast("long") - 1)))
    return F.aggregate(passes, F.struct(values.cast("array<int>").alias("a"), F.lit(1).alias("d")), step, lambda s: s["a"])


def _placed(matches: Column, pieces: Column) -> Column:
    """(start, end, match, before, after) of each match, in code points, from the pieces between them."""
    empty = F.array().cast("array<struct<start:int,end:int,match:string,before:string,after:string>>")
    lengths = F.zip_with(matches, F.slice(pieces, F.lit(1), F.size(matches)), lambda m, p: F.length(m) + F.length(p))
    parts = F.arrays_zip(
        matches.alias("m"), F.slice(pieces, F.lit(1), F.size(matches)).alias("p"), F.slice(pieces, F.lit(2), F.size(matches)).alias("q"), _scan(lengths, lambda x, y: x + y).alias("end")
    )

    def one(x: Column) -> Column:
        return F.struct((x["end"] - F.length(x["m"])).alias("start"), x["end"].alias("end"), x["m"].alias("match"), F.right(x["p"], F.lit(BEFORE)).alias("before"), F.left(x["q"], F.lit(1)).alias("after"))

    return F.when(F.size(matches) > 0, F.transform(parts, one)).otherwise(empty)


def _crosses(base: str, x: Column) -> Column:
    """Whether x overlaps a span of `base`, an array of spans in order that don't overlap: the last that begins before x ends tells."""

    def step(s: Column, _: Column) -> Column:
        mid = F.floor((s["low"] + s["high"]) / 2).cast("int")
        right = F.get(F.col(base), mid)["start"] < x["end"]
        more = s["low"] < s["high"]
        return F.struct(F.when(more & right, mid + 1).otherwise(s["low"]).alias("low"), F.when(more & ~right, mid).otherwise(s["high"]).alias("high"))

    whole = F.struct(F.lit(0).alias("low"), F.size(base).alias("high"))
    before = F.aggregate(F.sequence(F.lit(1), F.length(F.bin(F.size(base).cast("long")))), whole, step, lambda s: s["low"])
    return (F.size(base) > 0) & F.coalesce(F.get(F.col(base), before - 1)["end"] > x["start"], F.lit(False))


def _vote(yes: Column, no: Column | None = None) -> Column:
    """2 for yes, 0 for no, 1 for an abstention."""
    return F.when(yes, 2).when(no, 0).otherwise(1) if no is not None else F.when(yes, 2).otherwise(1)


def _votes(kind: str, x: Column) -> Column:
    """The votes of the labelers on a candidate."""
    match, digits = x["match"], _digits(x["match"])
    strict = match.rlike(rf"^(?:{BASE[kind]})$")  # the form alone: its soundness is the next labeler's business
    if kind == "email":
        tail = F.regexp_extract(match, r"(?<![\p{L}\p{N}-])([\p{L}\p{N}-]++)$", 1)
        check = _vote(tail.rlike(r"^\p{L}{2,24}$"), ~tail.rlike(r"^\p{L}{2,24}$"))
        known = _vote(F.lower(tail).isin(*DOMAINS))
    elif kind == "phone":
        check = _vote(_sound(kind, match), ~_sound(kind, match))
        known = _vote(match.startswith("+") & digits.rlike(rf"^(?:{CALLING})"), ~digits.rlike(rf"^0{{0,2}}(?:{CALLING})"))
    elif kind == "card":
        check = _vote(_luhn(match), ~_luhn(match))
        known = _vote(digits.rlike("^[3-6]"), ~digits.rlike("^[3-6]"))
    else:
        check = _vote(_octets(match), ~_octets(match))
        known = _vote(~digits.rlike("^(0|127|255)"), digits.rlike("^(0|127|255)"))
    near = _vote(x["before"].rlike(NEAR[kind]))
    glued = x["before"].rlike(r"[\p{L}\p{N}_]$") | x["after"].rlike(r"^[\p{L}\p{N}_]")
    around = F.when(glued | x["before"].rlike(NOT_PERSONAL), 0).otherwise(1)
    return F.array(_vote(strict), check, known, near, around)


def _scanned(docs: DataFrame) -> DataFrame:
    """docs with `_b_kind` (base) and `_c_kind` (candidates with votes) for each kind."""
    text = F.coalesce(F.col("text"), F.lit(""))
    found = docs.withColumns({f"_{a}_{k}": F.regexp_extract_all(text, F.lit(p), F.lit(0)) for a, ps in (("b", BASE), ("c", LOOSE)) for k, p in ps.items()})
    split = found.withColumns({f"_{a}p_{k}": F.when(F.size(f"_{a}_{k}") > 0, F.split(text, p, -1)) for a, ps in (("b", BASE), ("c", LOOSE)) for k, p in ps.items()})
    placed = split.withColumns({f"_{a}_{k}": _placed(F.col(f"_{a}_{k}"), F.col(f"_{a}p_{k}")) for a in "bc" for k in KINDS})
    base = {f"_b_{k}": F.filter(f"_b_{k}", _for(k, lambda k, x: _sound(k, x["match"]))) for k in KINDS}
    votes = {f"_c_{k}": F.transform(f"_c_{k}", _for(k, lambda k, x: F.struct(x["start"].alias("start"), x["end"].alias("end"), _votes(k, x).alias("votes")))) for k in KINDS}
    return placed.withColumns(base | votes)


def _estimate(counts: dict[tuple[int, ...], int], rounds: int = 40) -> dict[tuple[int, ...], float]:
    """Posterior that a candidate is personal, for each vote pattern: two classes, independent labelers."""
    post = {v: 1 / (1 + exp(-1.5 * sum(x - 1 for x in v))) for v in counts}
    for _ in range(rounds):
        seen = [[[1.0] * 3 for _ in range(LABELERS)] for _ in range(2)]
        prior = [1.0, 1.0]
        for v, n in counts.items():
            for z, w in enumerate((n * (1 - post[v]), n * post[v])):
                prior[z] += w
                for i, x in enumerate(v):
                    seen[z][i][x] += w
        for v in counts:
            score = [log(prior[z]) + sum(log(seen[z][i][x] / sum(seen[z][i])) for i, x in enumerate(v)) for z in (0, 1)]
            post[v] = 1 / (1 + exp(min(50.0, max(-50.0, score[0] - score[1]))))
    return post


def _classifier(counts: dict[tuple[int, ...], int], post: dict[tuple[int, ...], float], rounds: int = 300) -> tuple[float, list[list[float]]]:
    """Logistic regression of the posteriors on the votes, one weight for each labeler and vote."""
    bias, weights, total = 0.0, [[0.0] * 3 for _ in range(LABELERS)], sum(counts.values())
    for _ in range(rounds):
        g0, g = 0.0, [[0.0] * 3 for _ in range(LABELERS)]
        for v, n in counts.items():
            error = n / total * (1 / (1 + exp(-max(-50.0, min(50.0, bias + sum(weights[i][x] for i, x in enumerate(v)))))) - post[v])
            g0 += error
            for i, x in enumerate(v):
                g[i][x] += error
        bias -= 2 * g0
        weights = [[w - 2 * (d + 0.001 * w) for w, d in zip(a, b, strict=True)] for a, b in zip(weights, g, strict=True)]
    return bias, weights


def fit(docs: DataFrame) -> Weights:
    """Weights of the span classifier for each kind, from the vote patterns of all candidates in docs.

    A kind has 3 ** LABELERS patterns at most, so what reaches the driver has a fixed bound.
    """
    scanned = _scanned(docs.select("text"))
    rows = scanned.select(F.explode(F.concat(*(F.transform(f"_c_{k}", _for(k, lambda k, x: F.struct(F.lit(k).alias("kind"), x["votes"].alias("votes")))) for k in KINDS))).alias("x"))
    counts: dict[str, dict[tuple[int, ...], int]] = {}
    for r in rows.groupBy("x.kind", "x.votes").count().collect():
        counts.setdefault(r["kind"], {})[tuple(r["votes"])] = r["count"]
    return {k: _classifier(c, _estimate(c)) for k, c in counts.items()}


def _probability(votes: Column, bias: float, weights: list[list[float]]) -> Column:
    score = F.lit(bias)
    for i, own in enumerate(weights):
        score = score + F.element_at(F.array(*map(F.lit, own)), votes[i] + 1)
    return 1 / (1 + F.exp(-score))


def spans(docs: DataFrame, weights: Weights | None = None, accept: float = ACCEPT) -> DataFrame:
    """docs with `base` and `spans`: arrays of (start, kind_no, end, kind), by start, then kind.

    Starts and ends count code points, ends are exclusive. spans holds all of base, and candidates that
    the classifier accepts where they overlap no base span. A null text is an empty one and has none;
    repeated rows are judged each for itself; other columns pass through, columns named base or spans
    give way.
    """
    docs = docs.drop("base", "spans")
    weights = fit(docs) if weights is None else weights

    def of(k: str, x: Column) -> Column:
        return F.struct(x["start"].alias("start"), F.lit(KINDS.index(k)).alias("kind_no"), x["end"].alias("end"), F.lit(k).alias("kind"))

    def accepted(k: str, x: Column) -> Column:
        held = _crosses(f"_b_{k}", x)  # most often its own kind
        for j in KINDS:
            held = held if j == k else held | _crosses(f"_b_{j}", x)
        return (_probability(x["votes"], *weights[k]) >= accept) & ~held

    out = _scanned(docs).withColumn("base", F.sort_array(F.concat(*(F.transform(f"_b_{k}", _for(k, of)) for k in KINDS))))
    added = [
        F.transform(
            F.filter(f"_c_{k}", _for(k, accepted)),
            _for(k, of),
        )
        for k in KINDS
        if k in weights
    ]
    out = out.withColumn("spans", F.sort_array(F.concat("base", *added)))
    return out.select(*docs.columns, "base", "spans")


def _listed(col: str) -> Column:
    return F.array_join(F.transform(col, lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))), ",")


def digest(found: DataFrame) -> DataFrame:
    """The contract's columns."""
    counts = [F.size(F.filter("base", _for(k, lambda k, x: x["kind"] == k))).cast("long").alias(f"n_{k}") for k in KINDS]
    return found.select("doc_id", *counts, F.sha2(_listed("base"), 256).alias("base_sha256"), _listed("spans").alias("spans"))


#: Code points of the pieces that a text is cut to, so that a span is found without counting from the text's begin.
PIECE = 1024


def mask(found: DataFrame) -> DataFrame:
    """found with each run of overlapping spans in the text replaced by its first kind in brackets.

    A null text stays null; a text without spans stays as it is.
    """
    pieces = F.regexp_extract_all(F.col("text"), F.lit(rf"(?s).{{1,{PIECE}}}"), F.lit(0))
    reach = _scan(F.transform("spans", lambda x: x["end"]), lambda x, y: F.greatest(x, y))
    out = found.withColumns({"_pieces": F.when(F.size("spans") > 0, pieces), "_reach": F.when(F.size("spans") > 0, reach)})

    def between(a: Column, b: Column) -> Column:
        first = F.floor(a / PIECE).cast("int")
        held = F.array_join(F.slice("_pieces", first + 1, F.floor((b - 1) / PIECE).cast("int") - first + 1), "")
        return F.when(b > a, F.substr(held, a % PIECE + 1, b - a)).otherwise("")

    def cut(x: Column, i: Column) -> Column:
        before = F.when(i > 0, F.get(F.col("_reach"), i - 1)).otherwise(0)
        return F.when(x["start"] >= before, F.concat(between(before, x["start"]), F.lit("["), F.upper(x["kind"]), F.lit("]"))).otherwise("")

    masked = F.concat(F.array_join(F.transform("spans", cut), ""), between(F.element_at("_reach", -1), F.length("text")))
    return out.withColumn("text", F.when(F.size("spans") > 0, masked).otherwise(F.col("text"))).drop("_pieces", "_reach")
