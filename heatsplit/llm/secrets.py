"""Secret scans with DataFrame functions alone.

Three patterns give the base spans.  The method adds spans of high entropy:
runs of characters of a class (hexadecimal, base64-like) are candidates; a
window slides over each candidate, character counts are kept incrementally, and
a run whose densest window reaches its class's entropy is a span unless the
allow list knows it or a base span covers it.

Positions are code points, end exclusive.  A pattern is matched as "gap, then
match", anchored where the last match ended, so gap and match lengths add up to
positions.  Entropy of a window of w characters with counts c is
log2 w - (sum of c log2 c) / w; the running sum changes by two terms per step.

Defined cases: null text is empty and has no spans; repeated rows are scanned
each; very long texts are scanned whole; an empty table gives an empty result.
Only the id and text columns are read, other columns may have any name.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

ASSIGN = r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{14,}"
HEX = r"[0-9a-f]{16,}"
ASSIGN_VALUE = 12
KINDS = ("assign", "access", "hex", "entropy")

#: class name: (pattern of a whole run, window, least entropy in bits).  Thresholds lie between attainable values.
CLASSES = {
    "hex": (r"[0-9A-Fa-f]{20,}", 20, 3.001),
    "base64": (r"[A-Za-z0-9+/_=-]{24,}", 24, 3.901),
}
#: Candidates that are never secrets: a fullmatch of any suppresses them.  Words of one letter case without digits, paths and repeated marks.
ALLOW = (
    r"[A-Z]?[a-z]+",
    r"[A-Z]+",
    r"[A-Za-z]+(?:[-_/=+][A-Za-z]+)+",
    r"[-_=+/]*",
    r"[0-9]+",
)

_SPAN = "array<struct<kind:string,start:int,end:int,text:string>>"
_PLACE = "array<struct<kind:string,start:int,end:int>>"
#: Items that are folded into an array of their own.
BLOCK = 256


def _matches(text: Column, pattern: str, group: int | None = None) -> list[Column]:
    """Arrays of the gaps before the matches, the matches, and a group of them."""
    whole = F.lit(rf"\G((?s:.*?))({pattern})")
    idx = [1, 2] + ([2 + group] if group else [])
    return [F.regexp_extract_all(text, whole, F.lit(i)) for i in idx]


def _let(value: Column, use) -> Column:
    """``use(value)`` with the value computed once a row: inside a lambda, a plain expression is computed again at every step."""
    return F.element_at(F.transform(F.array(value), use), 1)


def _folded(items: Column, carry: Column, step, out: str) -> Column:
    """The arrays that ``step(carry, item) -> (carry, array)`` gives, joined.  Appending copies an array, so a block of items is
    folded into its own array first: the work grows with the items, not with their square."""

    def over(items):
        def block(acc, at):
            start = F.struct(acc["carry"].alias("carry"), F.array().cast(out).alias("out"))

            def one(inner, item):
                moved, made = step(inner["carry"], item)
                return F.struct(moved.alias("carry"), F.concat(inner["out"], made).alias("out"))

            return F.aggregate(F.slice(items, at, BLOCK), start, one, lambda inner: F.struct(inner["carry"].alias("carry"), F.concat(acc["out"], F.array(inner["out"])).alias("out")))

        begin = F.struct(carry.alias("carry"), F.array().cast(f"array<{out}>").alias("out"))
        return F.aggregate(F.sequence(F.lit(1), F.greatest(F.size(items), F.lit(1)), F.lit(BLOCK)), begin, block, lambda acc: F.flatten(acc["out"]))

    return _let(items, over)


def _located(kind: str, gaps: Column, matches: Column, values: Column | None = None) -> Column:
    """Spans of the matches; with ``values``, only those whose value is long enough."""
    both = F.zip_with(gaps, matches, lambda g, m: F.struct(F.char_length(g).alias("gap"), F.char_length(m).alias("n"), m.alias("m")))
    if values is not None:
        both = F.zip_with(both, values, lambda b, v: F.struct(b["gap"].alias("gap"), b["n"].alias("n"), b["m"].alias("m"), F.char_length(v).alias("v")))

    def step(at, b):
        span = F.array(F.struct(F.lit(kind).alias("kind"), (at + b["gap"]).alias("start"), (at + b["gap"] + b["n"]).alias("end"), b["m"].alias("text")))
        return at + b["gap"] + b["n"], span if values is None else F.when(b["v"] >= ASSIGN_VALUE, span).otherwise(F.array().cast(_SPAN))

    return _folded(both, F.lit(0), step, _SPAN)


def _spans(text: Column, kind: str, pattern: str, group: int | None = None) -> Column:
    """Spans of one kind; texts without any match skip the extraction."""
    return F.when(text.rlike(pattern), _located(kind, *_matches(text, pattern, group))).otherwise(F.array().cast(_SPAN))


def _clogc(c: Column) -> Column:
    return F.when(c > 0, c * F.log2(F.greatest(c, F.lit(1)).cast("double"))).otherwise(F.lit(0.0))


def densest_window(run: Column, window: int) -> Column:
    """Highest entropy of any window of the run, in bits.

    The fold holds one count for each distinct character of the run; a step adds
    the character that enters, takes off the one that leaves, and corrects the
    sum of c log2 c by the change of those two.  Characters are numbered once, so
    the work grows with the run's length."""

    def least(codes: Column, letters: Column) -> Column:
        zero = F.struct(F.array_repeat(F.lit(0), letters).alias("counts"), F.lit(0.0).alias("sum"), F.lit(1e9).alias("least"))

        def step(acc, i):
            enters = F.element_at(codes, i)
            leaves = F.when(i > window, F.element_at(codes, F.greatest(i - window, F.lit(1)))).otherwise(F.lit(0))
            moved = F.transform(acc["counts"], lambda c, k: c + (k + 1 == enters).cast("int") - (k + 1 == leaves).cast("int"))
            was_in = F.element_at(acc["counts"], enters)
            was_out = F.when(leaves > 0, F.element_at(acc["counts"], F.greatest(leaves, F.lit(1)))).otherwise(F.lit(0))
            change = F.when(enters == leaves, F.lit(0.0)).otherwise(_clogc(was_in + 1) - _clogc(was_in) + F.when(leaves > 0, _clogc(was_out - 1) - _clogc(was_out)).otherwise(F.lit(0.0)))
            total = acc["sum"] + change
            return F.struct(moved.alias("counts"), total.alias("sum"), F.when(i >= window, F.least(acc["least"], total)).otherwise(acc["least"]).alias("least"))

        return F.aggregate(F.sequence(F.lit(1), F.size(codes)), zero, step, lambda acc: acc["least"])

    def over(chars: Column) -> Column:
        numbered = lambda alphabet: F.struct(F.transform(chars, lambda c: F.array_position(alphabet, c).cast("int")).alias("codes"), F.size(alphabet).alias("letters"))
        return _let(_let(F.array_distinct(chars), numbered), lambda x: least(x["codes"], x["letters"]))

    return F.log2(F.lit(float(window))) - _let(F.slice(F.split(run, "(?!^)"), 1, F.char_length(run)), over) / window


def _reaches(window: int, bits: float):
    return lambda s: densest_window(s["text"], window) >= bits


def _dense(text: Column) -> Column:
    """Candidate runs of every class that reach its entropy and aren't allowed."""
    found = []
    allowed = "^(?:" + "|".join(ALLOW) + ")$"
    for pattern, window, bits in CLASSES.values():
        spans = F.filter(_spans(text, "entropy", pattern), lambda s: ~s["text"].rlike(allowed))
        found.append(F.filter(spans, _reaches(window, bits)))
    return F.concat(*found)


def scan(docs: DataFrame, id_col="doc_id", text_col="text") -> DataFrame:
    """doc_id and ``spans``: base spans, and entropy spans that no other span covers, by start, then kind as listed."""
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), _all_spans(F.coalesce(F.col(text_col).cast("string"), F.lit(""))).alias("spans"))


def _all_spans(text: Column) -> Column:
    base = F.concat(_spans(text, "assign", ASSIGN, 1), _spans(text, "access", ACCESS), _spans(text, "hex", HEX))
    dense = F.when(text.rlike("|".join(p for p, _, _ in CLASSES.values())), _dense(text)).otherwise(F.array().cast(_SPAN))
    rank = lambda s: F.struct(s["start"].alias("start"), F.array_position(F.array(*map(F.lit, KINDS)), s["kind"]).alias("rank"), s["end"].alias("end"), s["kind"].alias("kind"))
    ordered = F.array_sort(F.transform(F.concat(base, dense), rank))  # entropy last of those with one start, shorter ones first

    def step(reach, s):
        """``reach``: the farthest end of the spans so far, which all start here or earlier."""
        span = F.array(F.struct(s["kind"].alias("kind"), s["start"].alias("start"), s["end"].alias("end")))
        covered = (s["kind"] == KINDS[-1]) & (s["end"] <= reach)
        return F.greatest(reach, s["end"]), F.when(covered, F.array().cast(_PLACE)).otherwise(span)

    return _folded(ordered, F.lit(0), step, _PLACE)


def _joined(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def digest(docs: DataFrame, id_col="doc_id", text_col="text") -> DataFrame:
    """Counts of each base kind, a digest of the base spans, and all spans, per document."""
    found = scan(docs, id_col, text_col)
    count = lambda kind: F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("long")
    return found.select(
        "doc_id", *(count(k).alias(f"n_{k}") for k in KINDS[:3]),
        F.sha2(_joined(F.filter("spans", lambda s: s["kind"] != "entropy")), 256).alias("base_sha256"),
        _joined(F.col("spans")).alias("spans"), count("entropy").alias("n_entropy"),
    )


def redact(docs: DataFrame, text_col="text", mark="<secret>") -> DataFrame:
    """``docs`` with every span replaced by ``mark`` (overlapping spans by one); all other columns as they were."""
    text, spans = F.col(f"`{text_col}`"), F.col("`secret spans`")
    docs = docs.withColumn("secret spans", _all_spans(F.coalesce(text, F.lit(""))))
    zero = F.struct(F.lit("").alias("out"), F.lit(0).alias("end"))

    def step(acc, s):
        overlaps = (s["start"] < acc["end"]) & (acc["end"] > 0)
        before = F.when(overlaps, F.lit("")).otherwise(F.concat(F.substring(text, acc["end"] + 1, s["start"] - acc["end"]), F.lit(mark)))
        return F.when(s["end"] <= acc["end"], acc).otherwise(F.struct(F.concat(acc["out"], before).alias("out"), s["end"].alias("end")))

    done = F.aggregate(spans, zero, step, lambda acc: F.concat(acc["out"], F.substring(text, acc["end"] + 1, F.char_length(text))))
    return docs.withColumn(text_col, F.when(F.size(spans) > 0, done).otherwise(text)).drop("secret spans")
