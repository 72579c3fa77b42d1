"""Secret scan through a Boolean trigram index, in DataFrame operations only.

Each rule's regex is compiled, on the driver, to a Boolean query of trigrams that any match must
contain. The documents' postings for these trigrams are exploded from one pass over the texts;
a query intersects postings within its conjunctions and unites them over its alternatives, and
only the documents it returns are given to the regex. A rule without mandatory trigrams scans all
documents. Positions are code points, from the lengths of matches and of what lies between them.

Defined cases: null text is empty and has no spans; texts of any length are scanned whole;
repeated rows and null ids are told apart by their position in the files; an empty table gives an
empty result; further columns are ignored.
"""

from __future__ import annotations

import re
from dataclasses import dataclass
from itertools import product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialize, with_row_id

#: A conjunction of trigrams; a query is a disjunction of them. None stands for "any document".
Query = frozenset[frozenset[str]] | None
#: Literal alternatives that are tracked while a pattern is walked, at most.
MOST_LITERALS = 64


@dataclass(frozen=True)
class Rule:
    """kind, Java/RE2 pattern; a match counts if its group ``measured`` has ``least`` characters or more."""

    kind: str
    pattern: str
    measured: int
    least: int
    any_case: bool = False

    @property
    def regex(self) -> str:
        return f"(?i){self.pattern}" if self.any_case else self.pattern


#: Fixed values of the contract, in the order in which kinds are listed.
BASE_RULES = (
    Rule("assign", r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6, True),
    Rule("access", r"AKIA[A-Z0-9]+", 0, 20),
    Rule("hex", r"[0-9a-f]+", 0, 24),
)
#: Rules that the method adds.
MORE_RULES = (Rule("pem", r"-----BEGIN\x20[A-Z\x20]*PRIVATE\x20KEY-----", 0, 1),)


def _literals(parsed) -> list[set[str] | None]:
    """The pattern as a list of parts: a small set of literal strings, or None where anything may stand."""
    parts: list[set[str] | None] = []
    for op, value in parsed:
        name = str(op)
        if name == "LITERAL":
            parts.append({chr(value)})
        elif name == "SUBPATTERN":
            parts.append(_joined(_literals(value[3])))
        elif name == "BRANCH":
            options = [_joined(_literals(b)) for b in value[1]]
            parts.append(None if None in options else set().union(*options))
        elif name == "MAX_REPEAT" and value[0] == 0 and value[1] == 1:
            inner = _joined(_literals(value[2]))
            parts.append(None if inner is None else inner | {""})
        elif name == "IN" and value[0][0].__str__() != "NEGATE" and all(str(o) == "LITERAL" for o, _ in value):
            parts.append({chr(v) for _, v in value})
        else:
            parts.append(None)
    return parts


def _joined(parts: list[set[str] | None]) -> set[str] | None:
    """All strings of the parts in order, or None if there is no such short list."""
    out = {""}
    for p in parts:
        if p is None or len(out) * len(p) > MOST_LITERALS:
            return None
        out = {a + b for a, b in product(out, p)}
    return out


def trigram_query(pattern: str, any_case: bool = False) -> Query:
    """Trigrams (lower-cased) that a match must contain; None if none are mandatory."""
    from re import _parser

    runs: list[list[set[str]]] = [[]]
    for p in _literals(_parser.parse(pattern)):
        if p is None:
            runs.append([])
        else:
            runs[-1].append(p)
    query: set[frozenset[str]] = {frozenset()}
    for run in runs:
        best: set[str] | None = None
        for a in range(len(run)):  # the longest stretches of the run that stay a short list of strings
            for b in range(len(run), a, -1):
                words = _joined(run[a:b])
                if words and min(map(len, words)) >= 3:
                    best = words if best is None or min(map(len, words)) > min(map(len, best)) else best
                    break
        if best:
            query = {q | {w.lower()[k : k + 3] for k in range(len(w) - 2)} for q in query for w in best}
    if frozenset() in query:
        return None
    return frozenset(q for q in query if not any(other < q for other in query))  # what a shorter conjunction finds is found


def postings(texts: DataFrame, grams: list[str]) -> DataFrame:
    """The inverted index: (gram, _row) for each of the trigrams that a document has, in lower case."""
    low = texts.select("_row", F.lower("text").alias("low"))
    found = F.filter(F.array(*[F.when(F.col("low").contains(g), F.lit(g)) for g in grams]), lambda g: g.isNotNull())
    return low.select("_row", F.explode(found).alias("gram")).select("gram", "_row")


def candidates(index: DataFrame, rules: tuple[Rule, ...], queries: dict[str, Query]) -> DataFrame:
    """_row and one flag per indexed rule: postings intersected within conjunctions, united over them."""
    held = F.collect_set("gram").alias("grams")
    per_row = index.groupBy("_row").agg(held)
    flags = []
    for r in rules:
        if (q := queries[r.kind]) is not None:
            any_of = [F.size(F.array_intersect("grams", F.array(*map(F.lit, sorted(c))))) == len(c) for c in sorted(q, key=sorted)]
            flag = any_of[0]
            for c in any_of[1:]:
                flag = flag | c
            flags.append(flag.alias(f"may_{r.kind}"))
    return per_row.select("_row", *flags)


def rule_spans(text: Column, rule: Rule) -> Column:
    """array<struct<start, end>>: leftmost non-overlapping matches that count, in code points."""
    pattern = F.lit(rule.regex)
    whole = F.regexp_extract_all(text, pattern, F.lit(0))
    part = F.regexp_extract_all(text, pattern, F.lit(rule.measured))
    between = F.split(text, rule.regex, -1)
    ends = F.aggregate(
        F.arrays_zip(F.slice(between, 1, F.size(whole)).alias("gap"), whole.alias("hit"), part.alias("part")),
        F.struct(F.lit(0).cast("long").alias("at"), F.array().cast("array<struct<start:bigint,end:bigint>>").alias("spans")),
        lambda acc, m: F.struct(
            (acc["at"] + F.char_length(m["gap"]) + F.char_length(m["hit"])).cast("long").alias("at"),
            F.when(
                F.char_length(m["part"]) >= rule.least,
                F.concat(acc["spans"], F.array(F.struct((acc["at"] + F.char_length(m["gap"])).cast("long").alias("start"), (acc["at"] + F.char_length(m["gap"]) + F.char_length(m["hit"])).cast("long").alias("end")))),
            )
            .otherwise(acc["spans"])
            .alias("spans"),
        ),
        lambda acc: acc["spans"],
    )
    return ends


def narrowed(rule: Rule) -> Rule:
    """The same matches with the length in the pattern, where the whole match is one greedy run of a class."""
    if rule.measured == 0 and (m := re.fullmatch(r"(\w*)(\[[^\]]*\])\+", rule.pattern)) and not rule.any_case:
        return Rule(rule.kind, f"{m[1]}{m[2]}{{{rule.least - len(m[1])},}}", 0, rule.least)
    return rule


def scan(docs: DataFrame, rules: tuple[Rule, ...] = BASE_RULES + MORE_RULES) -> DataFrame:
    """doc_id and one column per rule's kind: array<struct<start, end>>."""
    texts = with_row_id(docs.select("doc_id", "text")).withColumn("text", F.coalesce("text", F.lit("")))
    queries = {r.kind: trigram_query(r.pattern, r.any_case) for r in rules}
    none = F.array().cast("array<struct<start:bigint,end:bigint>>")
    everywhere = [r for r in rules if queries[r.kind] is None]
    indexed = [r for r in rules if queries[r.kind] is not None]
    scanned = texts.select("doc_id", "_row", *[rule_spans(F.col("text"), narrowed(r)).alias(r.kind) for r in everywhere])
    if not indexed:
        return scanned.drop("_row")
    grams = sorted({g for r in indexed for c in queries[r.kind] for g in c})
    may = candidates(postings(texts, grams), rules, queries)
    some = F.lit(False)
    for r in indexed:
        some = some | F.col(f"may_{r.kind}")
    may = materialize(may.where(some), "secret-candidates")
    verified = texts.select("_row", "text").join(may.hint("shuffle_hash"), "_row").select("_row", *[F.when(F.col(f"may_{r.kind}"), rule_spans(F.col("text"), narrowed(r))).otherwise(none).alias(r.kind) for r in indexed])
    return scanned.join(verified.hint("shuffle_hash"), "_row", "left").select("doc_id", *[F.coalesce(r.kind, none).alias(r.kind) for r in rules])


def listing(kinds: list[str]) -> Column:
    """kind:start:end of all spans by start, then kind in the order given, joined by commas."""

    def tag(order: int, kind: str):
        return lambda s: F.struct(s["start"].alias("start"), F.lit(order).alias("order"), s["end"].alias("end"), F.lit(kind).alias("kind"))

    tagged = [F.transform(F.col(k), tag(i, k)) for i, k in enumerate(kinds)]
    ordered = F.array_sort(F.concat(*tagged))
    return F.concat_ws(",", F.transform(ordered, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))))
