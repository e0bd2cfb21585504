"""Personal data by weak supervision (DataFrame functions only).

Candidate spans come from the contract's patterns and from wider ones (spelt-out addresses, national
phone numbers, digit groups, IPv6; keys and passwords, which are a kind of their own, "secret", beside
the contract's four). Four labelers vote yes, no or nothing on each: the regex rule with its
validation, a gazetteer of known prefixes and suffixes, cue words in the text around, and the
characters that touch the span. The votes of the whole table are counted by kind and pattern (at
most 5 x 81 rows, whatever the input), expectation-maximisation over these counts estimates how
reliable each labeler is for each kind, and a logistic span classifier is fitted to the estimated
labels. Its weights become one SQL expression, which decides about the wider candidates; spans that
the contract's patterns find stay in any case.

Positions: a text is split at a pattern and the matches are taken out, so that the running sum of the
pieces' lengths gives each match's place, in code points. Running sums, and the sweep that keeps a
wider span apart from the contract's, work in blocks, so that a text of very many matches costs little
more than in proportion to them. Repeated groups are possessive, which matches
the same text here and needs no stack in proportion to the text.

Defined results: null text counts as empty and has no spans; repeated rows get equal spans; null ids
stay null; an empty table gives none; other columns are not read.
"""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialise

KINDS = ("email", "ip", "card", "phone")
SECRET = "secret"
ALL_KINDS = (*KINDS, SECRET)
#: Fixed values of the contract (groups made possessive).
BASE = {
    "email": r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
#: What a text must contain for a pattern to be tried.
NEEDS = {"email": "@", "phone": "+"}
NEEDS_MATCH = {"ip": r"[0-9]\.[0-9]", "card": r"[0-9](?:[\x20-]?[0-9]){11}"}
WIDER = {
    "email": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++\x20?(?:\[at\]|\(at\))\x20?[A-Za-z0-9-]++(?:\x20?(?:\[dot\]|\(dot\)|\.)\x20?[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9A-Fa-f:])[0-9A-Fa-f]{1,4}(?::[0-9A-Fa-f]{1,4}){7}(?![0-9A-Fa-f:])",
    "card": r"(?<![0-9.])[0-9]{4}(?:[./_][0-9]{4}){3}(?![0-9.])",
    "phone": r"(?<![0-9+().-])(?:\([0-9]{3}\)\x20?|[0-9]{3}[.-])[0-9]{3}[.-][0-9]{4}(?![0-9.-])",
    "secret": r"(?<![A-Za-z0-9])(?:AKIA[0-9A-Z]{16}(?![0-9A-Za-z])|(?i:password|passwd|secret|token|api_?key)\x20?[=:]\x20?[^\x20\x09-\x0D,;]{8,64}+)",
}
#: What a wider match must be for the regex rule to vote for it; others get its no.
WIDER_RULE = {"email": r"\x20?[A-Za-z]{2,}$", "ip": r"[0-9A-Fa-f]{3,4}", "phone": r"^\(?[2-9][0-9]{2}\)?[\x20.-]?[2-9]", "secret": r"[0-9]"}
WIDER_NEEDS = {"email": r"[\[(]at[\])]", "ip": r"[0-9A-Fa-f]:[0-9A-Fa-f]{1,4}:", "card": r"[0-9]{4}[./_][0-9]{4}", "phone": r"[0-9]{3}[).-]", "secret": r"AKIA[0-9A-Z]|(?i:password|passwd|secret|token|api_?key)\x20?[=:]"}
#: Gazetteer: patterns that known members of a kind match (issuer ranges, calling codes, suffixes, address blocks).
KNOWN = {
    "email": r"(?i)(?:\.|dot[\])]\x20?)(?:com|org|net|edu|gov|info|io|de|fr|es|uk|eu|ch|at|it|nl|mx|ca)$",
    "ip": r"^(?:10\.|127\.|192\.168\.|172\.(?:1[6-9]|2[0-9]|3[01])\.|2[0-9a-f]{3}:|fe80:|[1-9][0-9]{0,2}\.[0-9]+\.[0-9]+\.[1-9])",
    "card": r"^(?:4|5[1-5]|2[2-7]|3[47]|6011|65|35)",
    "phone": r"^\+(?:1|7|20|27|3[0-469]|4[013-9]|5[1-8]|6[0-6]|8[1246]|9[0-58])|^\(?[2-9][0-9]{2}",
    "secret": r"^AKIA|[=:]\x20?(?:[0-9a-f]{16,}|[A-Za-z0-9+/_-]{16,}=*)$",
}
#: Cue words around a span, in the four languages of the tables.
CUES = {
    "email": r"(?i)\b(?:e-?mail|mail|mailto|contact|contacto|kontakt|courriel|correo|write|adresse)\b",
    "ip": r"(?i)\b(?:ip|host|server|addr|address|from|login|servidor|serveur|client)\b",
    "card": r"(?i)\b(?:card|visa|mastercard|amex|credit|tarjeta|carte|karte|kreditkarte|payment)\b",
    "phone": r"(?i)\b(?:tel|phone|call|fax|mobile|cell|tel[eé]fono|t[eé]l[eé]phone|telefon|handy|anruf|whatsapp)\b",
    "secret": r"(?i)\b(?:key|keys|login|user|username|credentials|aws|access|auth|env|config|clave|passwort|mot de passe)\b",
}
AGAINST = r"(?i)(?:version|release|isbn|issn|doi|order|invoice|serial|chapter|section|build|id|no|nr)[.:#\x20]*$"
BEFORE, AFTER = 32, 16
SPAN = "struct<kind_no:int,start:int,end:int,base:boolean,v1:int,v2:int,v3:int,v4:int>"


def bind(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of a value that is computed once."""
    return F.transform(F.array(value), body)[0]


def running(values: str, zero: int, merge: str) -> str:
    """SQL text: for every element of a BIGINT array the merged elements before it, from ``zero``.

    ``merge`` names its sides {a} and {x}. An array that grows element by element is copied each time; in
    blocks of about the square root of the length n the copying is n ** 1.5 numbers in all instead of n ** 2.
    """
    walked = lambda block: f"aggregate({block}, named_struct('at', {zero}L, 'out', cast(array() as array<bigint>)), (a, x) -> named_struct('at', {merge.format(a='a.at', x='x')}, 'out', concat(a.out, array(a.at))))"
    width = "greatest(1, cast(ceil(sqrt(size(v))) as int))"
    blocks = f"transform(sequence(0, greatest(0, size(v) - 1), {width}), at -> {walked(f'slice(v, at + 1, {width})')})"
    heads = walked("transform(blocks, b -> b.at)") + ".out"
    laid = f"flatten(transform(blocks, (b, i) -> transform(b.out, x -> {merge.format(a='get(heads, i)', x='x')})))"
    return once(values, "v", once(blocks, "blocks", once(heads, "heads", laid)))


def once(value: str, name: str, body: str) -> str:
    """SQL text of ``body`` with ``name`` for a value that is computed once."""
    return f"transform(array({value}), {name} -> {body})[0]"


def matches(text: str, pattern: str) -> Column:
    """All leftmost non-overlapping matches of a pattern in a column with their places and surroundings."""
    rule = f"r'{pattern}'"
    pieces = f"named_struct('gaps', split({text}, {rule}, -1), 'hits', regexp_extract_all({text}, {rule}, 0))"
    before = running("transform(s.hits, (hit, i) -> cast(length(get(s.gaps, i)) + length(hit) as bigint))", 0, "{a} + {x}")
    begin = "cast(get(p, i) + length(get(s.gaps, i)) as int)"
    one = f"named_struct('start', {begin}, 'end', {begin} + length(hit), 'body', hit, 'before', right(get(s.gaps, i), {BEFORE}), 'after', left(get(s.gaps, i + 1), {AFTER}))"
    return F.expr(once(pieces, "s", once(before, "p", f"transform(s.hits, (hit, i) -> {one})")))


def luhn(digits: Column) -> Column:
    def total(d: Column) -> Column:
        def add(a: Column, i: Column) -> Column:
            v = F.substr(d, i, F.lit(1)).cast("int")
            twice = v * 2
            return a + F.when(i % 2 == 1, v).otherwise(F.when(twice > 9, twice - 9).otherwise(twice))

        return F.aggregate(F.sequence(F.lit(1), F.length(d)), F.lit(0), add) % 10 == 0

    return bind(F.reverse(digits), total)


def valid(kind: str, body: Column) -> Column:
    """The contract's checks of a match."""
    digits = F.regexp_replace(body, "[^0-9]", "")
    if kind == "ip":
        part = lambda p: F.regexp_replace(p, "^0+", "")
        small = lambda p: F.when(F.length(part(p)) <= 3, F.concat(F.lit("0"), part(p)).cast("int") <= 255).otherwise(False)
        return F.forall(F.split(body, r"\."), small)
    if kind == "card":
        return F.when(F.length(digits).between(14, 19), luhn(digits)).otherwise(False)
    if kind == "phone":
        return F.length(digits).between(10, 15)
    return F.lit(True)


def votes(kind: str, found: Column, base: bool) -> Column:
    """The span of one match with its four votes (1 yes, 0 none, -1 no)."""
    body, before, after = found["body"], found["before"], found["after"]
    ruled = valid(kind, body) if base or kind == "card" else body.rlike(WIDER_RULE[kind])
    cue = F.concat(before, F.lit(" "), after).rlike(CUES[kind])
    touched = before.rlike(r"[\p{L}\p{N}_]$") | after.rlike(r"^[\p{L}\p{N}_]")

    def made(ok: Column) -> Column:
        return F.struct(
            F.lit(ALL_KINDS.index(kind)).alias("kind_no"), found["start"].alias("start"), found["end"].alias("end"), (ok if base else F.lit(False)).alias("base"),
            F.when(ok, 1).otherwise(-1).alias("v1"),
            F.when(body.rlike(KNOWN[kind]), 1).otherwise(-1).alias("v2"),
            F.when(cue, 1).when(before.rlike(AGAINST), -1).otherwise(0).alias("v3"),
            F.when(touched, -1).otherwise(1).alias("v4"),
        ).cast(SPAN)

    return bind(ruled, made)


def voter(kind: str, base: bool) -> Callable[[Column], Column]:
    return lambda found: votes(kind, found, base)


def candidates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, spans ARRAY<STRUCT>) with every candidate of every row, by start and kind."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    none = F.array().cast(f"array<{SPAN}>")
    wanted = {k: F.contains(F.col("_text"), F.lit(NEEDS[k])) if k in NEEDS else F.col("_text").rlike(NEEDS_MATCH[k]) for k in KINDS}
    tried = [(k, wanted[k], BASE[k], True) for k in KINDS] + [(k, F.col("_text").rlike(WIDER_NEEDS[k]), WIDER[k], False) for k in ALL_KINDS]
    lists = [F.when(need, F.transform(matches("_text", pattern), voter(kind, base))).otherwise(none) for kind, need, pattern, base in tried]
    return docs.select(F.col(id_col).alias("id"), text.alias("_text")).select("id", F.concat(*lists).alias("spans"))


Weights = dict[int, tuple[float, dict[tuple[int, int], float]]]


def reliabilities(counts: dict[tuple[int, tuple[int, ...]], int], rounds: int = 50) -> dict[int, tuple[float, list[dict[int, dict[int, float]]]]]:
    """Per kind: the share of true spans, and P(vote | truth) of each labeler, by expectation-maximisation."""
    out = {}
    for kind in sorted({k for k, _ in counts}):
        rows = [(v, n) for (k, v), n in sorted(counts.items()) if k == kind]
        truth = [1 / (1 + math.exp(-1.5 * (2 * v[0] + sum(v[1:])))) for v, _ in rows]
        for _ in range(rounds):
            mass = {1: sum(n * t for (_, n), t in zip(rows, truth, strict=True)), 0: sum(n * (1 - t) for (_, n), t in zip(rows, truth, strict=True))}
            share = (mass[1] + 1) / (mass[0] + mass[1] + 2)
            table = []
            for j in range(len(rows[0][0])):
                by = {c: {s: 1.0 for s in (-1, 0, 1)} for c in (0, 1)}
                for (v, n), t in zip(rows, truth, strict=True):
                    by[1][v[j]] += n * t
                    by[0][v[j]] += n * (1 - t)
                table.append({c: {s: x / (mass[c] + 3) for s, x in by[c].items()} for c in (0, 1)})
            truth = []
            for v, _ in rows:
                yes = math.log(share) + sum(math.log(table[j][1][s]) for j, s in enumerate(v))
                no = math.log(1 - share) + sum(math.log(table[j][0][s]) for j, s in enumerate(v))
                truth.append(1 / (1 + math.exp(max(-60.0, min(60.0, no - yes)))))
        out[kind] = (share, table)
    return out


def posterior(model: tuple[float, list], vote: tuple[int, ...]) -> float:
    share, table = model
    odds = math.log(share / (1 - share)) + sum(math.log(table[j][1][s] / table[j][0][s]) for j, s in enumerate(vote))
    return 1 / (1 + math.exp(max(-60.0, min(60.0, -odds))))


def span_classifier(counts: dict[tuple[int, tuple[int, ...]], int], steps: int = 400) -> Weights:
    """Per kind: offset and weight of each (labeler, vote), by logistic regression on the estimated labels."""
    models = reliabilities(counts)
    out: Weights = {}
    for kind, model in models.items():
        rows = [(v, n) for (k, v), n in sorted(counts.items()) if k == kind]
        total = sum(n for _, n in rows)
        offset, weight = 0.0, {(j, s): 0.0 for j in range(4) for s in (-1, 0, 1)}
        for _ in range(steps):
            d0, d = 0.0, dict.fromkeys(weight, 0.0)
            for v, n in rows:
                z = offset + sum(weight[j, s] for j, s in enumerate(v))
                g = (1 / (1 + math.exp(-max(-60.0, min(60.0, z)))) - posterior(model, v)) * n / total
                d0 += g
                for j, s in enumerate(v):
                    d[j, s] += g
            offset -= 2.0 * d0
            for key in weight:
                weight[key] -= 2.0 * (d[key] + 1e-4 * weight[key])
        out[kind] = (offset, weight)
    return out


def probability(span: Column, weights: Weights) -> Column:
    """The classifier as one expression; a kind without any candidate in the table has probability 0."""
    score: Column | None = None
    for kind, (offset, weight) in weights.items():
        total = F.lit(offset)
        for j in range(4):
            vote = span[f"v{j + 1}"]
            total = total + F.when(vote == 1, weight[j, 1]).when(vote == 0, weight[j, 0]).otherwise(weight[j, -1])
        score = F.when(span["kind_no"] == kind, total) if score is None else score.when(span["kind_no"] == kind, total)
    return F.lit(0.0) if score is None else 1 / (1 + F.exp(-score))


#: Places of different kinds are this far apart in the sweep, further than any text is long.
APART = 1 << 40


def added(base: str, more: str) -> Column:
    """Those spans of ``more`` that overlap no span of ``base`` of their kind; both are columns of spans without overlaps of their own."""
    slim = lambda spans, kept: f"transform({spans}, s -> named_struct('start', s.start + s.kind_no * {APART}L, 'end', s.end + s.kind_no * {APART}L, 'base', {kept}, 'kind_no', s.kind_no))"
    far = 10 * APART
    ends = running("transform(spans, s -> if(s.base, s.end, -1L))", -1, "greatest({a}, {x})")
    starts = f"reverse({running(f'reverse(transform(spans, s -> if(s.base, s.start, {far}L)))', far, 'least({a}, {x})')})"
    free = "filter(spans, (s, i) -> not s.base and get(ends, i) <= s.start and get(starts, i) >= s.end)"
    back = f"transform({{}}, s -> named_struct('start', cast(s.start - s.kind_no * {APART}L as int), 'kind_no', s.kind_no, 'end', cast(s.end - s.kind_no * {APART}L as int)))"
    swept = once(f"array_sort(concat({slim(base, 'true')}, {slim(more, 'false')}))", "spans", once(ends, "ends", once(starts, "starts", free)))
    return F.expr(f"if(size({more}) = 0, {back.format(slim(more, 'false'))}, {back.format(swept)})")


def find(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", cut: float = 0.5) -> DataFrame:
    """(id, base, spans, secrets): ARRAY<STRUCT<start, kind_no, end>>, sorted; spans holds base and what the classifier adds to the contract's kinds."""
    found = materialise(candidates(docs, id_col, text_col))
    patterns = found.select(F.explode("spans").alias("s")).groupBy("s.kind_no", "s.v1", "s.v2", "s.v3", "s.v4").agg(F.count(F.lit(1)).alias("n"))
    counts = {(r["kind_no"], (r["v1"], r["v2"], r["v3"], r["v4"])): r["n"] for r in patterns.collect()}
    weights = span_classifier(counts)
    place = lambda s: F.struct(s["start"].alias("start"), s["kind_no"].alias("kind_no"), s["end"].alias("end"))
    split = found.select("id", F.filter("spans", lambda s: s["base"]).alias("base"), F.filter("spans", lambda s: ~s["base"] & (probability(s, weights) >= cut)).alias("more"))
    split = split.select("id", "base", F.transform("base", place).alias("own"), added("base", "more").alias("fresh"))
    listed_ = lambda s: s["kind_no"] < len(KINDS)
    return split.select(
        F.col("id").alias(id_col),
        F.array_sort("own").alias("base"),
        F.array_sort(F.concat("own", F.filter("fresh", listed_))).alias("spans"),
        F.array_sort(F.filter("fresh", lambda s: ~listed_(s))).alias("secrets"),
    )


def listed(spans: Column) -> Column:
    """kind:start:end of every span, comma-joined."""
    kinds = F.array(*[F.lit(k) for k in ALL_KINDS])
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", kinds[s["kind_no"]], s["start"].cast("string"), s["end"].cast("string"))), ",")


def digests(docs: DataFrame) -> DataFrame:
    """The contract's row per document; n_secret counts keys and passwords, n_personal all that was found."""
    found = find(docs)
    count = lambda k: F.size(F.filter("base", lambda s: s["kind_no"] == k)).cast("long")
    return found.select(
        "doc_id", *[count(k).alias(f"n_{name}") for k, name in enumerate(KINDS)], F.sha2(listed(F.col("base")).cast("binary"), 256).alias("base_sha256"), listed(F.col("spans")).alias("spans"),
        F.size("secrets").cast("long").alias("n_secret"), (F.size("spans") + F.size("secrets")).cast("long").alias("n_personal"),
    )
