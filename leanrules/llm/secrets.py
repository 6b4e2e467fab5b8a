"""Secret scans with DataFrame functions only.

Three base patterns give spans; candidate strings beside them (long runs of token characters) get a
sliding-window Shannon entropy for their character class, hexadecimal or base64. The counts of a window are packed, five bits each, into a few numbers:
a step adds one unit for the character that comes, takes one for that which goes, and changes the window's sum of c*log2(c) by two terms. An allow list
of shapes (no digit, no letter, few case or digit changes, UUIDs, dates) suppresses what is long but harmless.

Running sums and maxima over a text's matches take log2(matches) rounds over the array instead of an array that grows with every match, and no pattern
repeats a group, so a text of a million characters, or with a hundred thousand matches, takes seconds and no deep stack.

Defined results: a null text counts as empty and has no spans, nor has an empty one; a very long text is scanned whole, by the same steps; of matches that
start at one place (ties) the kinds come as listed; repeated rows are scanned each on its own; an empty table gives no rows; further columns pass through
`scan_secrets` untouched unless they bear the name of its result (base_col, spans_col), which then replaces them.
"""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# The base patterns, with the group whose length counts and its least length.
BASE = (
    ("assign", r"""(?i:(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+))""", 2, 6),
    ("access", r"AKIA[A-Z0-9]+", 0, 20),
    ("hex", r"[0-9a-f]{24,}", 0, 24),
)
#: What a text must hold before a base pattern is worth its positions.
GATES = {"assign": r"""(?i:passw(or)?d|secret|token|api_?key)["']?\x20*[:=]""", "access": r"AKIA[A-Z0-9]{16}", "hex": r"[0-9a-f]{24}"}

CANDIDATE = r"[A-Za-z0-9+/_=-]{20,}"
#: A candidate holds a digit within 20 characters of a run, else the allow list would drop it.
CANDIDATE_GATE = r"[A-Za-z0-9+/_=-]{20}"
ALPHABETS = {"hex": "0123456789abcdef", "base64": "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_-="}
WINDOW = 20
LEAST_BITS = {"hex": 3.0, "base64": 3.7}
ALLOWED = (
    r"^[^0-9]*$",  # no digit
    r"^[^A-Za-z]*$",  # no letter
    r"^[0-9a-fA-F]{8}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{12}$",  # a UUID
    r"^[A-Za-z_/=+-]*[0-9]{1,4}[=_/-]*$",  # a name with a number behind it
    r"^[=_/+-]*[0-9]{1,4}[A-Za-z_/=+-]*$",  # or before it
    r"(^|[/_=-])[0-9]{4}-[0-9]{2}-[0-9]{2}([/_=T-]|$)",  # a path or name with a date
)
#: Words and numbers between separators hold no letter beside a digit.
MIXED = r"[A-Za-z][0-9]|[0-9][A-Za-z]"
SPANS = "array<struct<kind:string,start:bigint,end:bigint,found:string>>"
BITS, EACH = 5, 12  # of a count; counts in a packed number
FAR = 1 << 62


def _let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body of value, which is computed once however often body names it."""
    return F.element_at(F.transform(F.array(value), body), 1)


def running(values: Column, combine: Callable[[Column, Column], Column], zero: int) -> Column:
    """combine over each element and all before it, by doubling the reach: log2(size) rounds over the array."""
    reaches = F.array(*[F.lit(1 << k) for k in range(31)])

    def doubled(acc: Column, reach: Column) -> Column:
        before = F.concat(F.array_repeat(F.lit(zero).cast("bigint"), reach), F.slice(acc, F.lit(1), F.size(acc) - reach))
        return F.when(reach < F.size(acc), F.zip_with(acc, before, combine)).otherwise(acc)

    return F.aggregate(reaches, values, doubled)


def _spans(text: Column, pattern: str, kind: Column) -> Column:
    """(kind, start, end, text) of each leftmost non-overlapping match: positions are the lengths of what lies between and of the matches."""
    found, between = F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), F.split(text, pattern, -1)

    def placed(found: Column) -> Column:
        sizes = F.zip_with(found, F.slice(between, F.lit(1), F.size(found)), lambda f, b: (F.length(f) + F.length(b)).cast("bigint"))
        ends = running(sizes, lambda x, y: x + y, 0)
        return F.zip_with(ends, found, lambda end, f: F.struct(kind.alias("kind"), (end - F.length(f)).alias("start"), end.alias("end"), f.alias("found")))

    return _let(found, placed)


def _base(text: Column, kind: str, pattern: str, group: int, least: int) -> Column:
    spans = _spans(text, pattern, F.lit(kind))
    if group:
        sizes = F.transform(F.regexp_extract_all(text, F.lit(pattern), F.lit(group)), F.length)
        spans = F.transform(F.filter(F.arrays_zip(spans.alias("span"), sizes.alias("size")), lambda x: x["size"] >= least), lambda x: x["span"])
    else:
        spans = F.filter(spans, lambda x: F.length(x["found"]) >= least)
    return F.when(text.rlike(GATES[kind]), spans).otherwise(F.array().cast(SPANS))


def peak_entropy(s: Column, alphabet: str, window: int = WINDOW) -> Column:
    """Largest Shannon entropy, in bits, of a window that slides over s; s has at least one window, of less than 32 characters."""
    part = F.array(*[F.lit(c * math.log2(c) if c else 0.0) for c in range(window + 1)])
    one, none = F.lit(1).cast("bigint"), F.lit(0).cast("bigint")
    zero = F.struct(F.array_repeat(none, -(-len(alphabet) // EACH)).alias("packed"), F.lit(0.0).alias("sum"), F.lit(1e9).alias("least"))

    def coded(c: Column) -> Column:  # which packed number counts the character, how far its count is shifted there, and the count's unit
        at = F.instr(F.lit(alphabet), c) - 1
        shift = at % EACH * BITS
        return F.struct(((at - at % EACH) / EACH).cast("int").alias("word"), shift.alias("shift"), F.call_function("shiftleft", one, shift).alias("unit"))

    def slid(codes: Column) -> Column:
        def step(acc: Column, at: Column) -> Column:
            come, gone = F.get(codes, at), F.get(codes, at - window)  # null before the first window is full
            count = lambda x: F.call_function("shiftright", F.get(acc["packed"], x["word"]), x["shift"]).bitwiseAND(F.lit(31).cast("bigint")).cast("int")
            same = F.coalesce((come["word"] == gone["word"]) & (come["shift"] == gone["shift"]), F.lit(False))
            more = F.get(part, count(come) + 1) - F.get(part, count(come))
            less = F.coalesce(F.get(part, count(gone) - 1) - F.get(part, count(gone)), F.lit(0.0))
            total = acc["sum"] + F.when(same, 0.0).otherwise(more + less)
            units = lambda x, i: F.when(i == x["word"], x["unit"]).otherwise(none)
            return F.struct(
                F.transform(acc["packed"], lambda v, i: v + units(come, i) - units(gone, i)).alias("packed"),
                total.alias("sum"),
                F.when(at >= window - 1, F.least(acc["least"], total)).otherwise(acc["least"]).alias("least"),
            )

        return F.aggregate(F.sequence(F.lit(0), F.size(codes) - 1), zero, step, lambda acc: F.lit(math.log2(window)) - acc["least"] / window)

    return _let(F.transform(F.split(s, ""), coded), slid)


def _apart(found: Column, base: Column) -> Column:
    """Candidates that no base span touches: both by start, with the furthest base end so far and the next base start."""
    mark = lambda spans, rank: F.transform(spans, lambda x: F.struct(x["start"].alias("start"), F.lit(rank).alias("rank"), x["end"].alias("end"), x["found"].alias("found")))

    def swept(spans: Column) -> Column:
        behind = running(F.transform(spans, lambda x: F.when(x["rank"] == 0, x["end"]).otherwise(F.lit(0).cast("bigint"))), lambda x, y: F.greatest(x, y), 0)
        ahead = F.reverse(running(F.reverse(F.transform(spans, lambda x: F.when(x["rank"] == 0, x["start"]).otherwise(F.lit(FAR)))), lambda x, y: F.least(x, y), FAR))
        open_ = F.zip_with(F.zip_with(behind, ahead, lambda x, y: F.struct(x.alias("behind"), y.alias("ahead"))), spans, lambda e, x: F.when((x["rank"] == 1) & (e["behind"] <= x["start"]) & (e["ahead"] >= x["end"]), x))
        return F.filter(open_, lambda x: x.isNotNull())

    return _let(F.array_sort(F.concat(mark(base, 0), mark(found, 1))), swept)


def _entropy_spans(text: Column, base: Column) -> Column:
    """Candidates that no base span touches and no allowed shape fits, whose windows reach their class's bits."""

    def suspicious(x: Column) -> Column:
        s = x["found"]
        ok = s.rlike(MIXED)
        for shape in ALLOWED:
            ok = ok & ~s.rlike(shape)
        bits = F.when(s.rlike(r"^[0-9a-fA-F]+$"), peak_entropy(F.lower(s), ALPHABETS["hex"]) - LEAST_BITS["hex"]).otherwise(peak_entropy(s, ALPHABETS["base64"]) - LEAST_BITS["base64"])
        return F.when(ok, bits >= 0).otherwise(False)

    def named(x: Column) -> Column:
        return F.struct(F.when(x["found"].rlike(r"^[0-9a-fA-F]+$"), "entropy_hex").otherwise("entropy_base64").alias("kind"), x["start"], x["end"], x["found"])

    found = F.filter(_apart(_spans(text, CANDIDATE, F.lit("entropy")), base), suspicious)
    return F.when(text.rlike(CANDIDATE_GATE), F.transform(found, named)).otherwise(F.array().cast(SPANS))


def _ordered(spans: Column) -> Column:
    """By start, then kind as listed."""
    order = F.array(*[F.lit(k) for k in ("assign", "access", "hex", "entropy_hex", "entropy_base64")])
    keyed = F.transform(spans, lambda x: F.struct(x["start"].alias("start"), F.array_position(order, x["kind"]).alias("rank"), x["kind"].alias("kind"), x["end"].alias("end")))
    return F.transform(F.array_sort(keyed), lambda x: F.struct(x["kind"].alias("kind"), x["start"].alias("start"), x["end"].alias("end")))


def scan_secrets(docs: DataFrame, text_col: str = "text", base_col: str = "base_spans", spans_col: str = "spans") -> DataFrame:
    """docs with base_col and spans_col: arrays of (kind, start, end) in code points, end exclusive. No shuffle."""
    text = F.coalesce(F.col(f"`{text_col}`").cast("string"), F.lit(""))
    base = F.concat(*[_base(text, *b) for b in BASE])
    with_base = docs.withColumn(base_col, base)
    whole = F.concat(F.col(f"`{base_col}`"), _entropy_spans(text, F.col(f"`{base_col}`")))
    return with_base.withColumn(spans_col, _ordered(whole)).withColumn(base_col, _ordered(F.col(f"`{base_col}`")))


def joined(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))), ",")


def redacted(text: Column, spans: Column, mark: str = "[SECRET]", page: int = 1024) -> Column:
    """text with each run of overlapping spans replaced by mark; spans by start. The text is cut into pages once, so that a gap is taken from its own pages."""
    begins = lambda x: x["start"]

    def cut(pages: Column) -> Column:
        def between(begin: Column, end: Column) -> Column:
            first = (begin - begin % page) / page
            some = F.array_join(F.slice(pages, first.cast("int") + 1, ((end - end % page) / page - first).cast("int") + 1), "")
            return F.substring(some, (begin % page).cast("int") + 1, (end - begin).cast("int"))

        def swept(reach: Column) -> Column:
            before = F.concat(F.array(F.lit(0).cast("bigint")), reach)
            gap = lambda begin, x: F.when(x.isNull(), between(begin, F.length(text).cast("bigint"))).when(x >= begin, F.concat(between(begin, x), F.lit(mark))).otherwise("")
            return F.array_join(F.zip_with(before, F.transform(spans, begins), gap), "")

        return _let(running(F.transform(spans, lambda x: x["end"]), lambda x, y: F.greatest(x, y), 0), swept)

    return F.when(F.size(spans) == 0, text).otherwise(_let(F.regexp_extract_all(text, F.lit(f"(?s).{{1,{page}}}"), F.lit(0)), cut))
