"""Personal data by weak supervision, in DataFrame and SQL functions only.

Base patterns find e-mail addresses, IP addresses, card and phone numbers; two looser
patterns propose further spans (secrets that are assigned to a name, and phone numbers
without a plus sign). On every candidate span five labelers vote for, against, or abstain:
a strict pattern, a checksum or range rule, a gazetteer, the words before the span, and the
span's own borders. Spark counts the vote patterns of the whole corpus; a table of at most
one row per kind and vote pattern goes to expectation-maximisation, which estimates how far
each labeler can be relied on and the probability of every pattern. A logistic span
classifier is fitted to these probabilities and runs as a column expression. Base spans
always stay; proposed ones are added where the classifier accepts them.

Spans are found without position functions: matches are wrapped in control characters, the
text is split at them, and the pieces' lengths give code-point offsets.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .stage import materialise

# The base patterns (possessive where no other match can exist) in kind order.
BASE = {
    "email": r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"(?<![0-9])[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
PROPOSED = {
    "secret": r"(?i:\b(?:api[_-]?key|access[_-]?key|auth[_-]?token|token|secret|password|passwd|pwd)\b[\x20\x09]*[=:][\x20\x09]*[\"']?)[A-Za-z0-9_/+=.-]{8,}",
    "local_phone": r"(?<![0-9+.)(-])(?<![0-9+)][\x20-])\(?[0-9]{3}\)?[\x20.-][0-9]{3}[.-][0-9]{4}(?![0-9-])",
}
KINDS = [*BASE, *PROPOSED]
LABELERS = ("pattern", "rule", "gazetteer", "context", "border")
STRICT = {
    "email": r"^[A-Za-z0-9][A-Za-z0-9._%+-]*@(?:[A-Za-z0-9-]+\.)+[A-Za-z]{2,}$",
    "ip": r"^(?:[1-9][0-9]{0,2})(?:\.(?:0|[1-9][0-9]{0,2})){3}$",
    "card": r"^(?:[0-9]{13,19}|[0-9]{4}(?:([\x20-])[0-9]{4})(?:\1[0-9]{4}){2}|[0-9]{4}([\x20-])[0-9]{6}\2[0-9]{5})$",
    "phone": r"^\+[1-9][0-9]{0,2}[\x20(.-].*$",
    "secret": r"[=:][\x20\x09]*[\"'](?:[0-9a-fA-F]{16,}|[A-Za-z0-9_/+=.-]{20,})$",
    "local_phone": r"^\([0-9]{3}\)[\x20][0-9]{3}-[0-9]{4}$",
}
GAZETTEER = {
    "email": r"(?i)@(?:mail[0-9]*\.|[a-z0-9-]*mail\.|(?:[a-z0-9-]+\.)*example\.)|\.(?:com|org|net|edu|gov|io|de|fr|es|uk|info)$",
    "ip": r"^(?!0\.|255\.255\.)",
    "card": r"^(?:4|5[1-5]|2[2-7]|3[47]|6(?:011|5))",
    "phone": r"^\+(?:1|7|2[07]|3[0-4679]|4[013-9]|5[1-8]|6[0-6]|8[1246]|9[0-58])(?![0-9]{13})",
    "secret": r"(?i)^(?:api|access|auth|token|secret|pass)",
    "local_phone": r"^\(?[2-9]",
}
CLOSED = ("card", "phone")  # kinds whose gazetteer is complete: what is not in it is voted against
CONTEXT = {
    "email": r"(?i)(?:mail|contact|write|reply|from|to)\W*$",
    "ip": r"(?i)(?:ip|host|server|address|from|client)\W*$",
    "card": r"(?i)(?:card|visa|master|credit|pay|number)\W*$",
    "phone": r"(?i)(?:tel|phone|call|mobile|fax|number)\W*$",
    "secret": r"(?i)(?:config|login|export|set|const)\W*$",
    "local_phone": r"(?i)(?:tel|phone|call|mobile|fax|number)\W*$",
}
AGAINST = r"(?i)(?:version|isbn|issn|doi|order|invoice|page|chapter|v)\W*$"
SPANS = "array<struct<start:int,ord:int,end:int,kind:string,value:string,before:string,after:string,valid:boolean>>"
#: Pseudo-counts of (vote, truth) that hold by construction: a one-digit checksum passes every
#: card and a tenth of all other numbers.
KNOWN = {("card", "rule"): {(1, 1): 199.0, (-1, 1): 1.0, (1, -1): 20.0, (-1, -1): 180.0}}
BEFORE = 24  # code points before a span that the context labeler sees
ACCEPT = 0.5


def _clean(text: Column) -> Column:
    """The marks used below never occur in the text; no pattern can tell the difference."""
    return F.translate(text, "\u0001\u0002", "\u0003\u0003")


def _matches(text: Column, pattern: str, kind: str) -> Column:
    """array<struct<start, ord, end, kind, value, before, after, valid>>, in text order."""
    parts = F.split(F.regexp_replace(text, F.lit(f"({pattern})"), F.lit("\u0001$1\u0002")), "\u0001")
    first = F.element_at(parts, 1)

    def step(acc: Column, piece: Column) -> Column:
        value = F.substring_index(piece, "\u0002", 1)
        rest = F.substr(piece, F.length(value) + 2, F.lit(BEFORE))
        end = acc["at"] + F.length(value)
        found = F.struct(
            acc["at"].alias("start"), F.lit(KINDS.index(kind)).alias("ord"), end.alias("end"), F.lit(kind).alias("kind"), value.alias("value"), acc["before"].alias("before"), F.substr(rest, F.lit(1), F.lit(1)).alias("after"), _valid(kind, value).alias("valid")
        )
        return F.struct((acc["at"] + F.length(piece) - 1).alias("at"), F.right(piece, F.lit(BEFORE)).alias("before"), F.array_append(acc["found"], found).alias("found"))

    start = F.struct(F.length(first).alias("at"), F.right(first, F.lit(BEFORE)).alias("before"), F.array().cast(SPANS).alias("found"))
    return F.aggregate(F.slice(parts, 2, F.greatest(F.size(parts) - 1, F.lit(0))), start, step, lambda acc: acc["found"])


def _digits(value: Column) -> Column:
    return F.regexp_replace(value, r"[^0-9]", "")


def luhn(value: Column) -> Column:
    """Whether the digits of ``value`` pass the Luhn checksum."""
    digits = F.reverse(_digits(value))
    places = F.sequence(F.lit(1), F.greatest(F.length(digits), F.lit(1)))
    worth = lambda d, i: F.when(i % 2 == 1, d).when(d > 4, d * 2 - 9).otherwise(d * 2)
    number = lambda i: F.coalesce(F.substr(digits, i, F.lit(1)).try_cast("int"), F.lit(0))
    return F.aggregate(F.transform(places, lambda i: worth(number(i), i)), F.lit(0), lambda a, d: a + d) % 10 == 0


def _valid(kind: str, value: Column) -> Column:
    if kind == "ip":
        return ~F.exists(F.split(value, r"\."), lambda p: ~p.rlike(r"^0*(?:[0-9]{1,2}|1[0-9]{2}|2[0-4][0-9]|25[0-5])$"))
    n = F.length(_digits(value))
    if kind == "card":
        return n.between(12, 19) & luhn(value)
    if kind == "phone":
        return n.between(9, 15)
    return F.lit(True)


def _proposed(text: Column, pattern: str, kind: str) -> Column:
    """The matches of one kind; the pattern runs only where a cheap test passes. Matches
    that fail the base checks stay as candidates (long runs of digits only as far as cards
    go): they are what the labelers can vote against."""
    worth = {
        "email": F.contains(text, F.lit("@")),
        "ip": text.rlike(r"[0-9]\.[0-9]"),
        "card": text.rlike(r"[0-9](?:[\x20-]?[0-9]){11}"),
        "phone": text.rlike(r"\+[0-9]"),
        "secret": text.rlike(r"[=:]"),
        "local_phone": text.rlike(r"[0-9]{3}[.-][0-9]{4}"),
    }[kind]
    found = _matches(text, pattern, kind)
    if kind == "card":
        found = F.filter(found, lambda s: F.length(_digits(s["value"])).between(12, 19))
    return F.when(worth, found).otherwise(F.array().cast(SPANS))


def candidates(text: Column) -> Column:
    """All base and proposed spans of a text, by start and then kind."""
    return F.array_sort(F.concat(*(_proposed(text, pattern, kind) for kind, pattern in (BASE | PROPOSED).items())))


def is_base(span: Column) -> Column:
    return (span["ord"] < len(BASE)) & span["valid"]


def _per_kind(kind: Column, make) -> Column:
    out = F.lit(0)
    for k in KINDS:
        out = F.when(kind == k, make(k)).otherwise(out)
    return out


def votes(span: Column) -> Column:
    """The labelers' votes on a span as an array of 1, 0 and -1."""
    value, before, kind = span["value"], span["before"], span["kind"]
    sign = lambda c: F.when(c, 1).otherwise(-1)
    digits = F.length(_digits(value))
    rule = {
        "email": sign(F.length(value) <= 254),
        "ip": sign(span["valid"] & ~value.rlike(r"^(?:0|127|2(?:4[0-9]|5[0-5]))\.")),
        "card": sign(span["valid"] & digits.isin(13, 14, 15, 16)),
        "phone": sign(span["valid"] & digits.between(10, 13)),
        "secret": sign(value.rlike(r"[0-9]") & (F.length(value) >= 20)),
        "local_phone": sign(digits == 10),
    }
    border = sign(~F.right(before, F.lit(1)).rlike(r"[A-Za-z0-9]") & ~span["after"].rlike(r"[A-Za-z0-9]"))
    return F.array(
        _per_kind(kind, lambda k: sign(value.rlike(STRICT[k]))),
        _per_kind(kind, lambda k: rule[k]),
        _per_kind(kind, lambda k: F.when(value.rlike(GAZETTEER[k]), 1).otherwise(-1 if k in CLOSED else 0)),
        _per_kind(kind, lambda k: F.when(before.rlike(AGAINST), -1).when(before.rlike(CONTEXT[k]), 1).otherwise(0)),
        border,
    )


def expectation_maximisation(rows: list[tuple[str, tuple[int, ...], int]], rounds: int = 40) -> tuple[dict, dict]:
    """Posterior of each (kind, votes) and reliabilities of each (kind, labeler).

    ``rows`` holds at most one entry per kind and vote pattern, so it is bounded whatever
    the corpus. Reliability tables are P(vote | true) and P(vote | false) with smoothing.
    """
    posterior: dict = {}
    reliability: dict = {}
    for kind in sorted({k for k, _, _ in rows}):
        own = [(v, n) for k, v, n in rows if k == kind]
        belief = {v: min(0.95, max(0.05, 0.5 + 0.15 * sum(v))) for v, _ in own}
        for _ in range(rounds):
            total = sum(n for _, n in own)
            yes = sum(n * belief[v] for v, n in own)
            prior = (yes + 1) / (total + 2)
            tables = []
            for i in range(len(LABELERS)):
                known = KNOWN.get((kind, LABELERS[i]), {})
                mass = {(x, y): 0.5 + known.get((x, y), 1.0 if x * y > 0 else 0.0) for x in (-1, 0, 1) for y in (-1, 1)}
                for v, n in own:
                    mass[v[i], 1] += n * belief[v]
                    mass[v[i], -1] += n * (1 - belief[v])
                tables.append({(x, y): mass[x, y] / sum(mass[z, y] for z in (-1, 0, 1)) for x in (-1, 0, 1) for y in (-1, 1)})
            for v, _ in own:
                odds = math.log(prior / (1 - prior)) + sum(math.log(t[x, 1] / t[x, -1]) for t, x in zip(tables, v, strict=True))
                belief[v] = 1 / (1 + math.exp(-max(-30, min(30, odds))))
        for v, _ in own:
            posterior[kind, v] = belief[v]
        for name, t in zip(LABELERS, tables, strict=True):
            reliability[kind, name] = t
    return posterior, reliability


def fit_classifier(rows: list[tuple[str, tuple[int, ...], int]], posterior: dict, rounds: int = 300, rate: float = 0.5) -> dict[str, list[float]]:
    """Logistic weights per kind (bias, then for and against of each labeler) on soft labels."""
    weights = {}
    for kind in sorted({k for k, _, _ in rows}):
        own = [([1.0, *(float(x == s) for x in v for s in (1, -1))], posterior[kind, v], n) for k, v, n in rows if k == kind]
        w, total = [0.0] * (1 + 2 * len(LABELERS)), sum(n for _, _, n in own)
        for _ in range(rounds):
            step = [0.0] * len(w)
            for f, y, n in own:
                p = 1 / (1 + math.exp(-sum(a * b for a, b in zip(w, f, strict=True))))
                for i, x in enumerate(f):
                    step[i] += n / total * (y - p) * x
            w = [a + rate * (g - 1e-4 * a) for a, g in zip(w, step, strict=True)]
        weights[kind] = w
    return weights


def probability(span: Column, weights: dict[str, list[float]]) -> Column:
    """The span classifier as an expression."""
    cast = votes(span)

    def score(kind: str) -> Column:
        w = weights.get(kind)
        if w is None:
            return F.lit(0.0)
        z = F.lit(w[0])
        for i in range(len(LABELERS)):
            vote = F.element_at(cast, i + 1)
            z = z + F.when(vote > 0, w[1 + 2 * i]).when(vote < 0, w[2 + 2 * i]).otherwise(0.0)
        return 1 / (1 + F.exp(-z))

    return _per_kind(span["kind"], score)


def _found(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    own = docs.select(F.col(id_col).cast("long").alias("doc_id"), _clean(text).alias("text"))
    return own.select("doc_id", candidates(F.col("text")).alias("found"))


def train(found: DataFrame) -> dict[str, list[float]]:
    """Weights of the span classifier, from the votes on all candidates (column ``found``)."""
    spans = found.select(F.explode("found").alias("span"))
    counted = spans.select(F.col("span.kind").alias("kind"), votes(F.col("span")).alias("votes")).groupBy("kind", "votes").count()
    rows = sorted((r["kind"], tuple(r["votes"]), r["count"]) for r in counted.collect())  # at most 6 * 3^5 rows
    return fit_classifier(rows, expectation_maximisation(rows)[0])


def _listing(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat(s["kind"], F.lit(":"), s["start"], F.lit(":"), s["end"])), ",")


def find_personal_data(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", weights: dict[str, list[float]] | None = None) -> DataFrame:
    """One row per document: doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans,
    found.

    ``found`` lists all accepted spans as structs in text order. Defined cases: null text
    counts as empty and has no spans; equal rows give equal rows; an empty table gives an
    empty result; other columns are ignored, whatever their names. Base spans of different
    kinds may overlap and all stay.
    """
    own = materialise(_found(docs, id_col, text_col), "spans")  # the patterns run once
    weights = train(own) if weights is None else weights
    keep = F.filter("found", lambda s: is_base(s) | (probability(s, weights) >= ACCEPT))
    own = own.select("doc_id", keep.alias("found"))
    base = F.filter("found", is_base)
    count = lambda kind: F.size(F.filter("found", lambda s: (s["kind"] == kind) & is_base(s))).cast("long").alias(f"n_{kind}")
    return own.select("doc_id", *(count(k) for k in BASE), F.sha2(_listing(base), 256).alias("base_sha256"), _listing(F.col("found")).alias("spans"), "found")


def redact(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", weights: dict[str, list[float]] | None = None) -> DataFrame:
    """``docs`` with every span that the classifier accepts replaced by its kind in angle
    brackets (of overlapping spans the first by start decides).

    The classifier decides on base spans too, so a run of digits that merely passes the
    checksum can stay. Defined cases: null texts stay null and empty ones empty; ids play no
    part, so null and repeated ones are rows like others; an empty table gives an empty
    result; other columns pass through. The candidates are written out with the rows, so the
    patterns run once.
    """
    text = F.col(text_col).cast("string")
    found = F.coalesce(candidates(_clean(text)), F.array().cast(SPANS))
    marked = materialise(docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row"), found.alias("found")), "marked")
    weights = train(marked) if weights is None else weights
    text = F.col(f"row.`{text_col}`").cast("string")
    taken = F.filter("found", lambda s: probability(s, weights) >= ACCEPT)

    def step(acc: Column, s: Column) -> Column:
        late = s["start"] >= acc["at"]
        said = F.concat(F.substr(text, acc["at"] + 1, s["start"] - acc["at"]), F.lit("<"), s["kind"], F.lit(">"))
        return F.struct(F.greatest(acc["at"], s["end"]).alias("at"), F.when(late, F.array_append(acc["out"], said)).otherwise(acc["out"]).alias("out"))

    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("out"))
    done = F.aggregate(taken, start, step, lambda acc: F.concat(F.array_join(acc["out"], ""), F.substr(text, acc["at"] + 1, F.length(text))))
    masked = F.when(F.size("found") > 0, done).otherwise(text)
    return marked.select(*(masked.alias(c) if c == text_col else F.col(f"row.`{c}`").alias(c) for c in docs.columns))
