"""Secret scan over a trigram inverted index, with DataFrame functions only.

A rule is a regular expression. From its parse tree follows a Boolean query over trigrams of the lower-cased text that
every match must fulfil: an OR of ANDs. The index holds (trigram, document) postings of the trigrams that the rules
ask for; postings are intersected and united by the queries, and only candidates are verified with the expression
itself. A rule without a mandatory trigram, such as a run of hexadecimal digits, scans every text.
"""

from __future__ import annotations

import re._constants as C
import re._parser as P
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rangedraw.session import stored


@dataclass(frozen=True)
class Rule:
    """kind and pattern; a match counts if its group has at least least characters. Classes list both cases."""

    kind: str
    pattern: str
    group: int = 0
    least: int = 1


def _either(word: str) -> str:
    return "".join(f"[{c.upper()}{c}]" if c.isalpha() else c for c in word)


_NAMES = "|".join(map(_either, ("password", "passwd", "secret", "token"))) + "|" + _either("api") + "_?" + _either("key")
# The base kinds, in the order that breaks ties, then those that the index makes cheap to add.
BASE = (
    Rule("assign", rf"""({_NAMES})["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6),
    # A greedy run that is too short never holds a longer one, so its least length may stand in the pattern.
    Rule("access", r"AKIA[A-Z0-9]{16,}", 0, 20),
    Rule("hex", r"[0-9a-f]{24,}", 0, 24),
)
MORE = (
    Rule("pem", r"-----BEGIN[A-Z\x20]*\x20PRIVATE\x20KEY-----"),
    Rule("forge", r"gh[pousr]_[A-Za-z0-9]+", 0, 40),
    Rule("chat", r"xox[abprs]-[A-Za-z0-9-]+", 0, 20),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]+\.eyJ[A-Za-z0-9_-]+\.[A-Za-z0-9_-]+"),
)
#: Alternatives that a query may hold before they are cut back to what all of them share.
ALTERNATIVES = 64

Query = frozenset[frozenset[str]]  # OR of ANDs; {frozenset()} holds for every text


def _and(a: Query, b: Query) -> Query:
    out = frozenset(x | y for x in a for y in b)
    return _least(out) if len(out) <= ALTERNATIVES else frozenset([frozenset()])


def _least(q: Query) -> Query:
    return frozenset(x for x in q if not any(y < x for y in q))


def _grams(text: str) -> frozenset[str]:
    return frozenset(text[i : i + 3] for i in range(len(text) - 2))


def _letters(item) -> set[str] | None:
    """Lower-cased characters that one position may hold, or None for many."""
    op, arg = item
    if op is C.LITERAL:
        return {chr(arg).lower()}
    if op is C.IN:
        out: set[str] = set()
        for kind, value in arg:
            if kind is C.LITERAL:
                out.add(chr(value).lower())
            elif kind is C.RANGE and value[1] - value[0] < 8:
                out |= {chr(c).lower() for c in range(value[0], value[1] + 1)}
            else:
                return None
        return out if len(out) <= 8 else None
    return None


def _walk(items, heads: frozenset[str]) -> tuple[Query, frozenset[str]]:
    """The query of a sequence, and the strings that it may end in so far; an empty string where nothing is known."""
    query: Query = frozenset([frozenset()])

    def settle(strings: frozenset[str]) -> Query:
        return _least(frozenset(_grams(s) for s in strings))

    for op, arg in items:
        letters = _letters((op, arg))
        if letters and len(heads) * len(letters) <= ALTERNATIVES:
            heads = frozenset(h + c for h in heads for c in letters)
            continue
        if op is C.SUBPATTERN:
            inner, heads = _walk(arg[3], heads)
            query = _and(query, inner)
            continue
        if op is C.BRANCH:
            ways = [_walk(branch, heads) for branch in arg[1]]
            together = frozenset().union(*(h for _, h in ways))
            if len(together) <= ALTERNATIVES and all(q == frozenset([frozenset()]) for q, _ in ways):
                heads = together
            else:
                query = _and(query, _least(frozenset().union(*(_and(q, settle(h)) for q, h in ways))))
                heads = frozenset([""])
            continue
        if op in (C.MAX_REPEAT, C.MIN_REPEAT):
            least, most, body = arg
            if most == 1 and least == 0:
                inner, longer = _walk(body, heads)
                if inner == frozenset([frozenset()]) and len(heads | longer) <= ALTERNATIVES and all(_letters(i) for i in body):
                    heads = heads | longer
                    continue
            query = _and(query, settle(heads))
            heads = frozenset([""])
            if least and most == least and least <= 8:
                for _ in range(least):
                    inner, heads = _walk(body, heads)
                    query = _and(query, inner)
            elif least:
                inner, ends = _walk(body, heads)
                query, heads = _and(_and(query, inner), settle(ends)), frozenset([""])
            continue
        if op is C.AT:
            continue
        query = _and(query, settle(heads))
        heads = frozenset([""])
    return query, heads


def trigram_query(pattern: str) -> list[list[str]]:
    """OR of ANDs of trigrams that any match's lower-cased text fulfils; [[]] if there is no mandatory trigram."""
    query, heads = _walk(P.parse(pattern), frozenset([""]))
    return sorted(sorted(x) for x in _and(query, _least(frozenset(_grams(h) for h in heads))))


def postings(docs: DataFrame, trigrams: list[str] | None, key: tuple[str, ...] = ("doc_id", "text_key")) -> DataFrame:
    """trigram and document key of each distinct trigram of a text; of the listed ones, or of all for a full index."""
    low = F.lower(F.coalesce("text", F.lit("")))
    if trigrams is None:
        grams = F.array_distinct(F.transform(F.sequence(F.lit(1), F.greatest(F.length(low) - 2, F.lit(1))), lambda i: F.substring(low, i, F.lit(3))))
    else:
        grams = F.array_compact(F.array(*[F.when(F.contains(F.col("low"), F.lit(t)), F.lit(t)) for t in trigrams]))
    return docs.withColumn("low", low).select(*key, F.explode(grams).alias("trigram"))


def candidates(index: DataFrame, rules: tuple[Rule, ...], key: tuple[str, ...] = ("doc_id", "text_key")) -> DataFrame:
    """Document keys with the kinds whose query their postings fulfil. Each posting is met once, in its key's group."""
    queries = {r.kind: q for r in rules if (q := trigram_query(r.pattern)) != [[]]}
    names = sorted({t for q in queries.values() for ands in q for t in ands})
    bit = {t: i for i, t in enumerate(names)}
    if len(names) > 62:
        lists = index.groupBy(*key).agg(F.collect_set("trigram").alias("have"))
        holds = lambda ands: F.size(F.array_intersect("have", F.array(*map(F.lit, ands)))) == len(ands)
    else:
        code = reduce(lambda c, t: c.when(F.col("trigram") == t, F.lit(1 << bit[t])), names[1:], F.when(F.col("trigram") == names[0], F.lit(1 << bit[names[0]]))) if names else F.lit(0)
        lists = index.groupBy(*key).agg(F.bit_or(code.cast("long")).alias("have"))
        holds = lambda ands: F.col("have").bitwiseAND(F.lit(sum(1 << bit[t] for t in ands))) == sum(1 << bit[t] for t in ands)
    kinds = [F.when(reduce(lambda a, b: a | b, map(holds, q)), F.lit(kind)) for kind, q in queries.items()]
    return lists.select(*key, F.array_compact(F.array(*kinds)).alias("kinds")).filter(F.size("kinds") > 0) if kinds else lists.select(*key, F.array().cast("array<string>").alias("kinds")).limit(0)


SPANS = "array<struct<start:int,place:int,end:int,kind:string>>"


def _parts(rule: Rule, order: int, where: Column) -> list[Column]:
    """Whole matches, judged groups and the gaps before them, as columns of their own so that each is made once."""
    of = lambda group: F.when(where, F.regexp_extract_all("text", F.lit(rule.pattern), F.lit(group)))
    judged = [of(rule.group).alias(f"judged{order}")] if rule.group else []
    return [of(0).alias(f"whole{order}"), *judged]


def spans(rule: Rule, order: int) -> Column:
    """A rule's leftmost non-overlapping matches by code points, from the columns of _parts()."""
    whole, judged = F.col(f"whole{order}"), F.col(f"judged{order}" if rule.group else f"whole{order}")
    gaps = F.slice(F.split("text", rule.pattern, -1), 1, F.size(whole))
    pieces = F.zip_with(F.zip_with(gaps, whole, lambda gap, m: F.struct(F.length(gap).alias("gap"), F.length(m).alias("n"))), judged, lambda p, g: F.struct(p["gap"].alias("gap"), p["n"].alias("n"), F.length(g).alias("g")))
    zero = F.struct(F.lit(0).alias("at"), F.array().cast(SPANS).alias("got"))

    def step(acc, p):
        start = acc["at"] + p["gap"]
        one = F.struct(start.alias("start"), F.lit(order).alias("place"), (start + p["n"]).alias("end"), F.lit(rule.kind).alias("kind"))
        return F.struct((start + p["n"]).alias("at"), F.when(p["g"] >= rule.least, F.concat(acc["got"], F.array(one))).otherwise(acc["got"]).alias("got"))

    return F.when(F.size(whole) > 0, F.aggregate(pieces, zero, step, lambda acc: acc["got"])).otherwise(zero["got"])


def scan(docs: DataFrame, rules: tuple[Rule, ...] = BASE + MORE, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Columns keep, text, and found: array<struct<start, place, end, kind>> by start, then the rules' order.

    A null text is empty. Rows that repeat a doc_id are scanned by their own text; a null doc_id is scanned like any.
    Kinds may overlap each other; within a kind spans do not. An empty table gives no row.
    """
    rows = _scanned(docs, rules, keep)
    return rows.select(*[F.col("row").getField(c).alias(c) for c in keep], "text", "found")


def _scanned(docs: DataFrame, rules: tuple[Rule, ...], keep: tuple[str, ...]) -> DataFrame:
    """row (a struct of the columns kept, so that their names meet none of ours), text, was_null, found."""
    keyed = docs.select(F.struct(*keep, F.lit(True).alias("_")).alias("row"), F.col("doc_id").alias("id"), F.col("text").isNull().alias("was_null"), F.coalesce("text", F.lit("")).alias("text"), F.xxhash64("text").alias("text_key"))
    names = sorted({t for r in rules for ands in trigram_query(r.pattern) for t in ands})
    index = postings(docs.select("doc_id", "text", F.xxhash64("text").alias("text_key")), names)
    found = candidates(index, rules).select(F.col("doc_id").alias("d"), F.col("text_key").alias("k"), "kinds")
    rows = keyed.join(found, F.col("id").eqNullSafe(F.col("d")) & (F.col("text_key") == F.col("k")), "left")
    where = lambda r: F.lit(True) if trigram_query(r.pattern) == [[]] else F.array_contains(F.coalesce("kinds", F.array().cast("array<string>")), r.kind)
    rows = rows.select("row", "was_null", "text", *[c for order, r in enumerate(rules) for c in _parts(r, order, where(r))])
    parts = [spans(r, order) for order, r in enumerate(rules)]
    return rows.select("row", "was_null", "text", F.array_sort(F.concat(*parts)).alias("found"))


def digest(found: DataFrame) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256 and spans of scanned rows."""
    base = [r.kind for r in BASE]
    text = lambda xs: F.array_join(F.transform(xs, lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))), ",")
    count = lambda kind: F.size(F.filter("found", lambda x: x["kind"] == kind)).cast("long").alias(f"n_{kind}")
    of_base = F.filter("found", lambda x: x["kind"].isin(base))
    return found.select("doc_id", *map(count, base), F.sha2(text(of_base), 256).alias("base_sha256"), text(F.col("found")).alias("spans"))


def redact(docs: DataFrame, rules: tuple[Rule, ...] = BASE + MORE, mark: str = "[SECRET]") -> DataFrame:
    """docs with every found span replaced by mark and n_chars following; other columns stay as they are.

    Overlapping spans of several kinds are replaced as one. Null texts stay null.
    """
    columns = docs.columns
    rest = tuple(c for c in columns if c != "text")
    rows = _scanned(docs, rules, rest)
    zero = F.struct(F.lit(0).alias("at"), F.lit("").alias("done"))

    def step(acc, s):
        fresh = s["start"] >= acc["at"]
        gap = F.substring(F.col("text"), acc["at"] + 1, F.greatest(s["start"] - acc["at"], F.lit(0)))
        return F.struct(F.greatest(acc["at"], s["end"]).alias("at"), F.when(fresh & ~((s["start"] == acc["at"]) & acc["done"].endswith(mark)), F.concat(acc["done"], gap, F.lit(mark))).otherwise(acc["done"]).alias("done"))

    cut = F.aggregate("found", zero, step, lambda acc: F.concat(acc["done"], F.substring(F.col("text"), acc["at"] + 1, F.length("text"))))
    new = F.when(F.col("was_null"), F.lit(None).cast("string")).when(F.size("found") > 0, cut).otherwise(F.col("text"))
    out = rows.select("row", "found", new.alias("text"))
    own = lambda c: F.col("row").getField(c)
    value = {"text": F.col("text")}
    if "n_chars" in columns:
        value["n_chars"] = F.when(F.size("found") > 0, F.length("text").cast(docs.schema["n_chars"].dataType)).otherwise(own("n_chars"))
    return out.select(*[value[c].alias(c) if c in value else own(c).alias(c) for c in columns])
