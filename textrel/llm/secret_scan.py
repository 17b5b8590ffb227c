"""Secret scans behind a trigram inverted index, in DataFrame functions only (operator 4).

Each rule's regex is turned into a Boolean trigram query: each literal string
that a match must hold gives its first and last trigram. Postings (trigram, document) are
kept for the trigrams that some rule needs; their intersection, one row per
document, names each rule's candidates, and the regex then verifies those
whole texts. A rule with no mandatory trigram scans every text.

Matches are leftmost and do not overlap within a kind; a match whose measured
group is too short is dropped after it has been consumed. Positions are code
points. A null text counts as empty; rows with a null or repeated key are
scanned like any other (candidates are looked up by key, null-safe, and a
false candidate only costs a scan). Very long texts are scanned whole, an empty
table gives no row. Columns of the input stay as they are, but for one named
``secrets``, which ``find_secrets`` replaces.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce
from operator import and_, or_

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from textrel.scratch import Scratch, bounded

#: Column that carries candidate rules past the input's own columns.
MARK = "__candidate_rules"
#: Literal alternatives, and characters of a class, followed before a part counts as open.
MOST_STRINGS, MOST_CLASS = 256, 4


@dataclass(frozen=True)
class Rule:
    """A kind of secret: its regex, and the group that must have ``least`` characters."""

    kind: str
    pattern: str
    group: int
    least: int


#: The base kinds in their listed order.
BASE_RULES = (
    Rule("assign", r"""([pP][aA][sS][sS][wW][oO][rR][dD]|[pP][aA][sS][sS][wW][dD]|[sS][eE][cC][rR][eE][tT]|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6),
    Rule("access", r"AKIA[A-Z0-9]+", 0, 20),
    Rule("hex", r"[0-9a-f]+", 0, 24),
)


class Syntax:
    """The syntax tree of a regex, as nested tuples: ("text", characters), ("one", choices or None), ("or", branches),
    ("times", least, most or None, part) and ("all", parts).

    Knows what such rules use: literals, escapes, classes, groups, alternatives and quantifiers. Anything
    else is refused, since a part that is misread could lose matches.
    """

    OPEN = set("dDwWsS")  # classes that stand for many characters

    def __init__(self, pattern: str):
        self.pattern, self.at = pattern, 0

    @classmethod
    def of(cls, pattern: str):
        parser = cls(pattern)
        tree = parser._branches()
        if parser.at < len(pattern):
            raise ValueError(f"unbalanced ) in {pattern}")
        return tree

    def _peek(self) -> str:
        return self.pattern[self.at : self.at + 1]

    def _take(self) -> str:
        if self.at >= len(self.pattern):
            raise ValueError(f"{self.pattern} ends too soon")
        self.at += 1
        return self.pattern[self.at - 1]

    def _branches(self):
        branches = [self._sequence()]
        while self._peek() == "|":
            self.at += 1
            branches.append(self._sequence())
        return branches[0] if len(branches) == 1 else ("or", branches)

    def _sequence(self):
        parts = []
        while self._peek() not in ("", "|", ")"):
            parts.append(self._quantified(self._atom()))
        return ("all", parts)

    def _atom(self):
        c = self._take()
        if c == "(":
            if self.pattern.startswith("?:", self.at):
                self.at += 2
            elif self._peek() == "?":
                raise ValueError(f"no look-around or flags in {self.pattern}")
            inner = self._branches()
            if self._take() != ")":
                raise ValueError(f"unbalanced ( in {self.pattern}")
            return inner
        if c == "[":
            return self._class()
        if c == ".":
            return ("one", None)
        if c == "\\":
            return self._escape()
        if c in "^$*+?{":
            raise ValueError(f"{c} is not understood in {self.pattern}")
        return ("text", c)

    def _escape(self):
        c = self._take()
        if c == "x":
            digits = self._take() + self._take()
            return ("text", chr(int(digits, 16)))
        if c in self.OPEN:
            return ("one", None)
        if c.isalnum():
            raise ValueError(f"\\{c} is not understood in {self.pattern}")
        return ("text", c)

    def _class(self):
        start, found, many = self.at, [], self._peek() == "^"
        while self._peek() != "]" or self.at == start:
            c = self._take()
            if c == "\\":
                one = self._escape()
                many |= one[0] == "one"
                c = one[1] or ""
            elif c == "-" and found and self._peek() != "]":
                many = True  # a range
            found.append(c)
        self.at += 1
        return ("one", None if many or len(found) > MOST_CLASS else found)

    def _quantified(self, part):
        c = self._peek()
        if c and c in "?*+{":
            self.at += 1
            least, most = {"?": (0, 1), "*": (0, None), "+": (1, None)}.get(c) or self._counts()
            if self._peek() and self._peek() in "?+":
                self.at += 1  # how it matches does not change what it must hold
            return ("times", least, most, part)
        return part

    def _counts(self):
        low, _, high = self.pattern[self.at : (end := self.pattern.index("}", self.at))].partition(",")
        comma, self.at = "," in self.pattern[self.at : end], end + 1
        return int(low), (int(high) if high else None) if comma else int(low)


class _Strings:
    """Collects what a regex must hold: an AND over ORs of trigram sets."""

    def __init__(self):
        self.now, self.need = {""}, []

    def flush(self) -> None:
        # both ends of a string say nearly as much as all its trigrams, for fewer postings
        grams = {frozenset({s[:3], s[-3:]}) if len(s) >= 3 else frozenset() for s in self.now}
        least = [g for g in grams if not any(o < g for o in grams)]
        if all(least):
            self.need.append(least)
        self.now = {""}

    def append(self, tails: set[str] | None) -> None:
        if tails is None or len(self.now) * len(tails) > MOST_STRINGS:
            self.flush()
        if tails is not None:
            self.now = {s + t for s in self.now for t in tails}

    def follow(self, part) -> None:
        tails = _tails(part)
        if tails is not None:
            self.append(tails)
        elif part[0] == "all":
            for p in part[1]:
                self.follow(p)
        elif part[0] == "times" and part[1] >= 1:
            self.follow(part[3])
            self.flush()
        else:
            self.flush()


def _tails(part) -> set[str] | None:
    """Return the folded strings that a part can match, or None if they are too many."""
    kind = part[0]
    if kind == "text":
        return {part[1].lower()}
    if kind == "one":
        return None if part[1] is None else {c.lower() for c in part[1]}
    if kind == "or":
        some = [_tails(b) for b in part[1]]
        return None if None in some else set().union(*some)
    if kind == "times":
        inner = _tails(part[3]) if part[1:3] in ((0, 1), (1, 1)) else None
        return None if inner is None else inner | ({""} if part[1] == 0 else set())
    out = {""}
    for p in part[1]:
        some = _tails(p)
        if some is None or len(out) * len(some) > MOST_STRINGS:
            return None
        out = {a + b for a in out for b in some}
    return out


def trigram_query(pattern: str) -> list[list[frozenset[str]]]:
    """Return the AND of ORs of trigram sets that every match holds, in lower case; empty if none is mandatory."""
    found = _Strings()
    found.follow(Syntax.of(pattern))
    found.flush()
    return found.need


def _grams(rules) -> list[str]:
    return sorted({g for r in rules for alternatives in trigram_query(r.pattern) for grams in alternatives for g in grams})


def postings(docs: DataFrame, rules=BASE_RULES, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Return the inverted index (gram, key) of the trigrams that the rules need."""
    folded = docs.select(F.col(key).alias("key"), F.lower(F.col(text)).alias("low"))  # once for all trigrams
    held = F.array_compact(F.array(*[F.when(F.col("low").contains(g), F.lit(g)) for g in _grams(rules)]))
    return folded.select("key", F.explode(held).alias("gram"))


def candidates(index: DataFrame, rules=BASE_RULES) -> DataFrame:
    """Intersect postings: one row (key, candidate rules) per document that may match an indexed rule."""
    held = index.groupBy("key").agg(F.collect_set("gram").alias("grams"))  # a set of the rules' trigrams at most
    named = []
    for r in rules:
        if need := trigram_query(r.pattern):
            each = [reduce(or_, [reduce(and_, [F.array_contains("grams", g) for g in sorted(grams)]) for grams in alternatives]) for alternatives in need]
            named.append(F.when(reduce(and_, each), F.lit(r.kind)))
    return held.select("key", F.array_compact(F.array(*named)).alias("rules")).where(F.size("rules") > 0)


def _with_candidates(docs: DataFrame, rules, key: str, text: str) -> tuple[DataFrame, dict[str, Column]]:
    """Join each document with its candidate rules; return also, for each kind, whether to scan it."""
    body = F.coalesce(F.col(text), F.lit(""))
    if not _grams(rules):
        return docs.withColumn(MARK, F.lit(None).cast("array<string>")), {r.kind: F.lit(True) for r in rules}
    found = candidates(postings(docs.select(F.col(key), body.alias(text)), rules, key, text), rules).withColumnRenamed("rules", MARK)
    found = Scratch(docs.sparkSession, "secrets").table(found, "candidates")
    joined = docs.join(bounded(found), docs[key].eqNullSafe(found["key"]), "left").select(*[docs[c] for c in docs.columns], MARK)
    scan = {r.kind: F.coalesce(F.array_contains(MARK, r.kind), F.lit(False)) if trigram_query(r.pattern) else F.lit(True) for r in rules}
    return joined, scan


def _tight(rule: Rule) -> str:
    """A pattern whose whole match is measured and ends in one open class needs no filter afterwards."""
    kind, parts = Syntax.of(rule.pattern)
    literal = kind == "all" and all(p[0] == "text" for p in parts[:-1])
    if rule.group == 0 and literal and parts[-1][:3] == ("times", 1, None) and parts[-1][3][0] == "one" and rule.pattern.endswith("]+"):
        return f"{rule.pattern[:-1]}{{{rule.least - len(parts) + 1},}}"
    return rule.pattern


def matches(text: Column, rule: Rule) -> Column:
    """Return a rule's kept matches as an array of (start, stop), from the pieces between and the matches themselves."""
    pattern = F.lit(_tight(rule))
    whole, gaps = F.regexp_extract_all(text, pattern, F.lit(0)), F.split(text, pattern, -1)
    sized = F.regexp_extract_all(text, pattern, F.lit(rule.group)) if rule.group else whole
    parts = F.transform(whole, lambda m, i: F.struct(F.length(F.get(gaps, i)).alias("gap"), F.length(m).alias("size"), F.length(F.get(sized, i)).alias("measured")))
    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,stop:int>>").alias("out"))

    def step(acc, p):
        begin = acc["at"] + p["gap"]
        one = F.struct(begin.alias("start"), (begin + p["size"]).alias("stop"))
        return F.struct((begin + p["size"]).alias("at"), F.when(p["measured"] >= rule.least, F.array_append(acc["out"], one)).otherwise(acc["out"]).alias("out"))

    return F.aggregate(parts, start, step, lambda acc: acc["out"])


def _labelled(number: int, kind: str):
    return lambda s: F.struct(s["start"].alias("start"), F.lit(number).alias("rule"), s["stop"].alias("stop"), F.lit(kind).alias("kind"))


def _is(kind: str):
    return lambda s: s["kind"] == kind


def find_secrets(docs: DataFrame, rules=BASE_RULES, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Add ``secrets``, an array of (start, rule number, stop, kind) in order, to ``docs``."""
    docs = docs.drop("secrets")
    joined, scan = _with_candidates(docs, rules, key, text)
    body = F.coalesce(F.col(text), F.lit(""))
    none = F.array().cast("array<struct<start:int,stop:int>>")
    found = []
    for n, r in enumerate(rules):
        spans = F.when(scan[r.kind] & body.rlike(_tight(r)), matches(body, r)).otherwise(none)
        found.append(F.transform(spans, _labelled(n, r.kind)))
    return joined.withColumn("secrets", F.array_sort(F.concat(*found))).drop(MARK)


def redact(docs: DataFrame, rules=BASE_RULES, key: str = "doc_id", text: str = "text", mark: str = "[SECRET]") -> DataFrame:
    """Replace every secret in the text column by ``mark``; rules apply in their order."""
    joined, scan = _with_candidates(docs, rules, key, text)
    for r in rules:
        body, pattern = F.col(text), F.lit(_tight(r))
        whole, gaps = F.regexp_extract_all(body, pattern, F.lit(0)), F.split(body, pattern, -1)
        sized = F.regexp_extract_all(body, pattern, F.lit(r.group)) if r.group else whole
        pieces = F.transform(gaps, lambda g, i: F.concat(g, F.when(i >= F.size(whole), F.lit("")).when(F.length(F.get(sized, i)) >= r.least, F.lit(mark)).otherwise(F.get(whole, i))))
        joined = joined.withColumn(text, F.when(scan[r.kind] & body.rlike(_tight(r)), F.array_join(pieces, "")).otherwise(body))
    return joined.drop(MARK)


def report(docs: DataFrame, rules=BASE_RULES) -> DataFrame:
    """Report each document's number of secrets by kind and their places."""
    found = find_secrets(docs.select("doc_id", "text"), rules)
    listed = F.array_join(F.transform("secrets", lambda s: F.concat_ws(":", s["kind"], s["start"], s["stop"])), ",")
    counts = [F.size(F.filter("secrets", _is(r.kind))).cast("long").alias(f"n_{r.kind}") for r in rules]
    return found.select("doc_id", *counts, F.sha2(listed.cast("binary"), 256).alias("base_sha256"), listed.alias("spans"))
