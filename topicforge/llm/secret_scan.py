"""Secret scanning through a trigram inverted index, in DataFrame expressions only.

From each rule's regular expression a Boolean query over trigrams follows: AND
along a sequence, OR across alternatives.  The trigrams that the queries name are
looked up in each text; a document's postings, one bit a trigram, are intersected
as the queries say; and only documents that satisfy a rule's query are searched by
its expression.  A rule without mandatory trigrams (a run of hexadecimal digits)
searches every document.

All postings of a document come from its one row, so `scan_secrets` intersects them
where the row is read and sends no text anywhere.  `trigram_index` and `intersect`
are the same index as a table, for rules that are to be searched for again later.

Positions come from the pieces between matches: a match starts after the code
points of all pieces and matches before it.  These sums are taken in blocks of
about the square root of the number of matches, as arrays can't be appended to in
place.

Defined results: a null text is empty; a null doc_id is an id like any other;
repeated rows each give a row; an empty table gives an empty table; further
columns are ignored.
"""

from __future__ import annotations

import re._constants as rc
import re._parser as rp
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

GRAM = 3
#: More alternatives than this are not multiplied out; the part then asks for nothing.
MOST_ALTERNATIVES = 64
#: A text of a conjunction asks for so many of its trigrams, of rare letters first; fewer conditions keep every match.
MOST_GRAMS = 2
#: Trigrams of one word of bits.
WORD = 62
# Characters from rare to frequent in running text and code.
RARE = "zqxjkvbpygfw"


@dataclass(frozen=True)
class Rule:
    """A kind of secret: leftmost non-overlapping matches of `pattern` of which `least` code points are in group `part`."""

    kind: str
    pattern: str
    part: int = 0
    least: int = 1


# The kinds of secret in the order in which spans at one start are listed.
RULES = (
    Rule("assign", r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 12),
    Rule("access", r"AKIA[A-Z0-9]{14,}"),
    Rule("hex", r"[0-9a-f]{16,}"),
    Rule("private_key", r"-----BEGIN (?:[A-Z]+ )?PRIVATE KEY-----"),
    Rule("web_token", r"eyJ[A-Za-z0-9_-]{10,}\.[A-Za-z0-9_-]{10,}\.[A-Za-z0-9_-]{10,}"),
    Rule("code_host", r"gh[pousr]_[A-Za-z0-9]{36}"),
    Rule("chat_host", r"xox[abprs]-[A-Za-z0-9-]{10,}"),
    Rule("cloud_api", r"AIza[A-Za-z0-9_-]{35}"),
)
BASE_KINDS = ("assign", "access", "hex")

# ---- Boolean trigram queries -------------------------------------------------
# A query is True (asks for nothing), a trigram, ("and", ...) or ("or", ...).


def _both(op: str, parts: list) -> object:
    flat = []
    for p in parts:
        if p is True:
            if op == "or":
                return True
            continue
        flat.extend(p[1:] if isinstance(p, tuple) and p[0] == op else [p])
    flat = sorted(set(flat), key=str)
    if op == "or":  # a or (a and b) is a
        sets = [frozenset(q[1:]) if isinstance(q, tuple) and q[0] == "and" else frozenset([q]) for q in flat]
        flat = [q for q, own in zip(flat, sets, strict=True) if not any(other < own for other in sets)]
    return True if not flat else flat[0] if len(flat) == 1 else (op, *flat)


def _strings(item, fold: bool) -> list[str] | None:
    """All texts an element may match, if few; else None."""
    kind, value = item
    if kind is rc.LITERAL:
        return [chr(value).lower()]
    if kind is rc.IN:
        chars = set()
        for k, v in value:
            if k is rc.LITERAL:
                chars.add(chr(v).lower())
            elif k is rc.RANGE and v[1] - v[0] < 8:
                chars |= {chr(c).lower() for c in range(v[0], v[1] + 1)}
            else:
                return None
        return sorted(chars) if len(chars) <= 8 else None
    if kind is rc.MAX_REPEAT and value[1] is not rc.MAXREPEAT and value[1] <= 3 and len(value[2]) == 1:
        inner = _strings(value[2][0], fold)
        return None if inner is None else _power(inner, value[0], value[1])
    if kind is rc.SUBPATTERN:
        return _all_strings(value[3])
    if kind is rc.BRANCH:
        out: list[str] = []
        for branch in value[1]:
            if (got := _all_strings(branch)) is None:
                return None
            out += got
        return sorted(set(out)) if len(out) <= MOST_ALTERNATIVES else None
    return None


def _power(inner: list[str], least: int, most: int) -> list[str] | None:
    out, level = [], [""]
    for n in range(most + 1):
        if n >= least:
            out += level
        level = [a + b for a in level for b in inner]
    return sorted(set(out)) if len(out) <= MOST_ALTERNATIVES else None


def _all_strings(items) -> list[str] | None:
    out = [""]
    for item in items:
        got = _strings(item, True)
        if got is None or len(out) * len(got) > MOST_ALTERNATIVES:
            return None
        out = [a + b for a in out for b in got]
    return sorted(set(out))


def _rarest(text: str) -> list[str]:
    grams = dict.fromkeys(text[i : i + GRAM] for i in range(len(text) - GRAM + 1))
    return sorted(grams, key=lambda g: (-sum(not c.isalpha() or c in RARE for c in g), g))[:MOST_GRAMS]


def _of_strings(strings: list[str]) -> object:
    return _both("or", [_both("and", _rarest(s)) for s in strings])


def _query(items) -> object:
    parts, run = [], [""]
    for item in items:
        got = _strings(item, True)
        if got is not None and len(run) * len(got) <= MOST_ALTERNATIVES:
            run = [a + b for a in run for b in got]
            continue
        parts.append(_of_strings(run))
        run = [""] if got is None else got
        kind, value = item
        if got is None:
            if kind is rc.SUBPATTERN:
                parts.append(_query(value[3]))
            elif kind is rc.BRANCH:
                parts.append(_both("or", [_query(b) for b in value[1]]))
            elif kind is rc.MAX_REPEAT and value[0] >= 1:
                parts.append(_query(value[2]))
    parts.append(_of_strings(run))
    return _both("and", parts)


def trigram_query(pattern: str) -> object:
    """The Boolean query, over trigrams in lower case, that every text with a match of `pattern` satisfies."""
    return _query(rp.parse(pattern))


def trigrams_of(query) -> set[str]:
    if query is True:
        return set()
    return {query} if isinstance(query, str) else set().union(*(trigrams_of(q) for q in query[1:]))


def _holds(query, words: list[Column], bit: dict[str, int]) -> Column:
    if query is True:
        return F.lit(True)
    if isinstance(query, str):
        at = bit[query]
        return words[at // WORD].bitwiseAND(F.lit(1 << at % WORD)) != 0
    parts = [_holds(q, words, bit) for q in query[1:]]
    out = parts[0]
    for p in parts[1:]:
        out = (out & p) if query[0] == "and" else (out | p)
    return out


def _marks(words: list[Column], rules: tuple[Rule, ...], grams: list[str]) -> Column:
    """The numbers of the rules, as bits, whose query holds."""
    bit = {g: i for i, g in enumerate(grams)}
    marks = F.lit(0).cast("long")
    for i, r in enumerate(rules):
        query = trigram_query(r.pattern)
        if query is not True:
            marks = marks.bitwiseOR(F.when(_holds(query, words, bit), F.lit(1 << i)).otherwise(F.lit(0)).cast("long"))
    return marks


def named_trigrams(rules: tuple[Rule, ...]) -> list[str]:
    if len(rules) > WORD:
        raise ValueError(f"one word of bits holds {WORD} rules; scan in several passes")
    return sorted(set().union(*(trigrams_of(trigram_query(r.pattern)) for r in rules)))


# ---- index, intersection, verification --------------------------------------


def _postings(text: Column, grams: list[str]) -> Column:
    """The trigrams that a text has, letters in either case, as words of bits."""

    def found(low: Column) -> Column:
        words = []
        for k in range(0, max(1, len(grams)), WORD):
            word = F.lit(0).cast("long")
            for i, g in enumerate(grams[k : k + WORD]):
                word = word.bitwiseOR(F.when(F.contains(low, F.lit(g)), F.lit(1 << i)).otherwise(F.lit(0)).cast("long"))
            words.append(word)
        return F.array(*words)

    # bound in a lambda, the text is put in lower case once and not once a trigram
    return F.transform(F.array(F.lower(text)), found)[0]


def trigram_index(docs: DataFrame, grams: list[str], key: str = "doc_id", text: str = "text") -> DataFrame:
    """Postings (gram: its number in `grams`, key) of the given trigrams, letters in either case."""
    held = docs.select(F.col(key), _postings(F.coalesce(F.col(text), F.lit("")), grams).alias("words"))
    bit = lambda i: F.get("words", (i / WORD).cast("int")).bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("long"), i % WORD)) != 0
    return held.select(key, F.explode(F.filter(F.sequence(F.lit(0), F.lit(max(0, len(grams) - 1))), bit)).alias("gram"))


def intersect(postings: DataFrame, rules: tuple[Rule, ...], grams: list[str], key: str = "doc_id") -> DataFrame:
    """(key, candidate): the numbers of the rules, as bits, whose query the document's trigrams satisfy.

    A document's postings come from one row, so partial aggregation folds them before the exchange.
    """
    parts = range(-(-len(grams) // WORD))
    one = lambda k: F.when((F.col("gram") / WORD).cast("int") == k, F.call_function("shiftleft", F.lit(1).cast("long"), F.col("gram") % WORD)).otherwise(F.lit(0))
    held = postings.groupBy(key).agg(*[F.bit_or(one(k)).alias(f"word{k}") for k in parts])
    return held.select(key, _marks([F.col(f"word{k}") for k in parts], rules, grams).alias("candidate")).filter("candidate != 0")


def _sums(sizes: Column) -> Column:
    """Array of (start, end) of the matches, from an array of (gap before, length), in time of n * sqrt(n)."""
    step = F.greatest(F.lit(64), F.ceil(F.sqrt(F.size(sizes))).cast("int"))
    last = (F.greatest(F.size(sizes), F.lit(1)) - 1) / step
    blocks = F.transform(F.sequence(F.lit(0), F.floor(last).cast("int")), lambda c: F.slice(sizes, c * step + 1, step))
    totals = F.transform(blocks, lambda b: F.aggregate(b, F.lit(0), lambda n, x: n + x["g"] + x["m"]))
    none = F.array().cast("array<struct<start:int,end:int>>")
    bases = F.aggregate(
        totals, F.struct(F.lit(0).alias("at"), F.array().cast("array<int>").alias("out")),
        lambda acc, n: F.struct((acc["at"] + n).alias("at"), F.array_append(acc["out"], acc["at"]).alias("out")),
    )["out"]
    walked = lambda block, base: F.aggregate(
        block, F.struct(base.alias("at"), none.alias("out")),
        lambda acc, x: F.struct(
            (acc["at"] + x["g"] + x["m"]).alias("at"),
            F.array_append(acc["out"], F.struct((acc["at"] + x["g"]).alias("start"), (acc["at"] + x["g"] + x["m"]).alias("end"))).alias("out"),
        ),
    )["out"]
    # bound in a lambda: blocks and bases are made once
    return F.transform(F.array(F.struct(blocks.alias("b"), bases.alias("a"))), lambda t: F.flatten(F.zip_with(t["b"], t["a"], walked)))[0]


def _spans(text: Column, rule: Rule) -> Column:
    """Array of structs (start, end) of a rule's matches, code points, by start."""
    pattern = F.lit(rule.pattern)
    found = F.regexp_extract_all(text, pattern, F.lit(0))
    gaps = F.split(text, rule.pattern, -1)
    pairs = F.arrays_zip(F.transform(gaps, F.char_length).alias("g"), F.transform(found, F.char_length).alias("m"))
    sizes = F.slice(pairs, F.lit(1), F.size(pairs) - 1)  # the last piece has no match behind it
    walked = F.transform(F.array(sizes), _sums)[0]
    if rule.least > 1:
        parts = F.transform(F.regexp_extract_all(text, pattern, F.lit(rule.part)), F.char_length)
        walked = F.transform(
            F.filter(F.arrays_zip(walked.alias("s"), parts.alias("n")), lambda x: x["n"] >= F.lit(rule.least)), lambda x: x["s"]
        )
    return F.when(F.regexp_like(text, pattern), walked).otherwise(F.array().cast("array<struct<start:int,end:int>>"))


def _ranked(spans: Column, rank: int, kind: str) -> Column:
    return F.transform(spans, lambda s: F.struct(s["start"].alias("start"), F.lit(rank).alias("rank"), F.lit(kind).alias("kind"), s["end"].alias("end")))


def scan_secrets(docs: DataFrame, rules: tuple[Rule, ...] = RULES, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, spans: array of (start, rank, kind, end), by start, then in the rules' order; no exchange."""
    grams = named_trigrams(rules)
    body = F.coalesce(F.col(text).cast("string"), F.lit(""))
    rows = docs.select(F.col(doc_id).alias("doc_id"), body.alias("text"), _postings(body, grams).alias("words"))
    words = [F.get("words", F.lit(k)) for k in range(max(1, -(-len(grams) // WORD)))]
    return _verified(rows.withColumn("candidate", _marks(words, rules, grams)), rules)


def scan_indexed(docs: DataFrame, postings: DataFrame, rules: tuple[Rule, ...], grams: list[str], doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """As `scan_secrets`, of documents with ids of their own, by an index that `trigram_index` made earlier of trigrams with all those named."""
    keys = intersect(postings, rules, grams, doc_id).withColumnRenamed(doc_id, "_key")
    rows = docs.select(F.col(doc_id).alias("doc_id"), F.coalesce(F.col(text).cast("string"), F.lit("")).alias("text"))
    return _verified(rows.join(keys, F.col("doc_id").eqNullSafe(F.col("_key")), "left").withColumn("candidate", F.coalesce("candidate", F.lit(0))), rules)


def _verified(rows: DataFrame, rules: tuple[Rule, ...]) -> DataFrame:
    none = F.array().cast("array<struct<start:int,rank:int,kind:string,end:int>>")
    per_rule = []
    for i, r in enumerate(rules):
        found = _ranked(_spans(F.col("text"), r), i, r.kind)
        per_rule.append(found if trigram_query(r.pattern) is True else F.when(F.col("candidate").bitwiseAND(F.lit(1 << i)) != 0, found).otherwise(none))
    return rows.select("doc_id", F.array_sort(F.concat(*per_rule)).alias("spans"))


def listed(spans: Column) -> Column:
    return F.concat_ws(",", F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))))


def secret_digest(scanned: DataFrame, base: tuple[str, ...] = BASE_KINDS) -> DataFrame:
    """doc_id, n_<kind> of the base kinds, base_sha256, and all spans listed."""
    count = lambda k: F.size(F.filter("spans", lambda s: s["kind"] == k)).cast("long").alias(f"n_{k}")
    of_base = F.filter("spans", lambda s: s["kind"].isin(*base))
    return scanned.select("doc_id", *[count(k) for k in base], F.sha2(listed(of_base), 256).alias("base_sha256"), listed(F.col("spans")).alias("spans"))
