"""Personal data: fixed patterns, and contextual extraction bootstrapped from what they find. DataFrame functions only.

The fixed patterns give the seed entities of four kinds; a value in a key format that stands right after an assignment sign is a seed of a fifth
kind, ``secret``.  Lexical patterns are the one and the two words before an entity and after it (a word and the marks around it); one-word
patterns also hold the shape of the value.  Candidate instances are runs of digits with separators, tokens that mix letters and digits, and
addresses spelt out with "at" and "dot", where no fixed pattern lies.  Patterns and values make a bipartite graph whose edges are counted before they are shuffled;
each round a pattern's confidence is the share of its values that are known (against one unknown more), and a
value's score is the noisy-or of its patterns' confidences.  Values that reach the threshold are known in
the next round.  At the end every candidate below a confident pattern becomes a span of the kind of its most confident pattern.

Regular expressions are written so that they run in time linear in the text: a match may begin only where a run begins or where
the last match ended.  Places of the k matches of a text come from sums over blocks of sqrt(k), so they cost k^1.5.  Spans count code points, end exclusive.

Defined results: null or empty text has no spans; very long texts are searched whole; an empty table gives no rows; rows with equal id and text get equal spans;
overlaps between kinds stay; failing matches are dropped without a retry; equal confidences take the kind listed first; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

from ..plans.staging import Staged

KINDS = ("email", "ip", "card", "phone")
ALL_KINDS = (*KINDS, "secret")
# fixed values: the published patterns of the four kinds, in possessive form
_LOCAL = r"[A-Za-z0-9._%+-]"
PATTERNS = {
    "email": rf"(?:\G|(?<!{_LOCAL})){_LOCAL}++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
_MAYBE = {"email": "@", "ip": r"[0-9]\.[0-9]", "card": r"[0-9][\x20-]?[0-9][\x20-]?[0-9][\x20-]?[0-9][\x20-]?[0-9]", "phone": r"\+[0-9]"}
# fixed values: formats of keys (digests in hexadecimal, prefixed access keys)
_KEY = r"^(?:[0-9a-f]{32}|[0-9a-f]{40}|[0-9a-f]{64}|[0-9A-F]{32}|[0-9A-F]{40}|[0-9A-F]{64}|AKIA[0-9A-Z]{16}|gh[opsu]_[A-Za-z0-9]{36})$"
_ASSIGNED = r"[=:]\x20?[\"'`]?$"
_WS = r"\x20\x09-\x0D"
_TOKEN = r"[A-Za-z0-9_+/.:=@-]"
_MIXED = rf"(?:\G|(?<!{_TOKEN}))(?=[A-Za-z_+/.:=@-]*+[0-9])(?=[0-9_+/.:=@-]*+[A-Za-z]){_TOKEN}++"
_DIGITS = r"(?:\G|(?<![A-Za-z0-9_]))[+(]?[0-9]++(?:[().\x20/-]{1,2}[0-9]++)*+[A-Za-z_]*+"
_SPELT = r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++\x20?(?:\[at\]|\(at\)|\x20at\x20|at\x20)\x20?[A-Za-z0-9-]++(?:\x20?(?:\[dot\]|\(dot\)|dot\x20)\x20?[A-Za-z0-9-]++)++"
ROUNDS, MIN_SUPPORT, CONFIDENT = 3, 3, 0.6
EQUAL = 1e-9  # scores this near the threshold reach it, so that the order of a product decides nothing
_SPAN = "array<struct<start:bigint,end:bigint,found:string>>"


def let(value: Column, use) -> Column:
    """``use(value)`` with ``value`` evaluated once, inside lambdas, too."""
    return F.element_at(F.transform(F.array(value), use), 1)


def running_sums(values: Column) -> Column:
    """Inclusive running sums of an array of numbers, by blocks of about the square root of its size."""
    total = lambda a: F.aggregate(a, F.lit(0).cast("bigint"), lambda x, y: x + y)

    def by_blocks(values: Column, width: Column) -> Column:
        blocks = F.transform(F.sequence(F.lit(0), F.greatest(F.ceil(F.size(values) / width).cast("int") - 1, F.lit(0))), lambda b: total(F.slice(values, b * width + 1, width)))
        before = lambda bl: F.transform(bl, lambda _, b: total(F.slice(bl, F.lit(1), b)))
        return let(let(blocks, before), lambda bf: F.transform(values, lambda _, i: F.element_at(bf, F.floor(i / width).cast("int") + 1) + total(
            F.slice(values, F.floor(i / width).cast("int") * width + 1, i % width + 1))))

    return let(values, lambda v: let(F.greatest(F.ceil(F.sqrt(F.size(v))).cast("int"), F.lit(1)), lambda w: by_blocks(v, w)))


def find_all(text: Column, pattern: str, maybe: str | None = None) -> Column:
    """All leftmost non-overlapping matches as (start, end, found), from the matches and the gaps between them."""

    def places(found: Column) -> Column:
        gaps = F.split(text, pattern, -1)
        pairs = F.zip_with(found, F.slice(gaps, F.lit(1), F.size(found)), lambda x, g: F.struct(
            (F.char_length(g) + F.char_length(x)).cast("bigint").alias("step"), F.char_length(x).cast("bigint").alias("size"), x.alias("found")))
        return let(pairs, lambda ps: F.zip_with(ps, running_sums(F.transform(ps, lambda e: e["step"])), lambda e, at: F.struct(
            (at - e["size"]).alias("start"), at.alias("end"), e["found"].alias("found"))))

    none = F.array().cast(_SPAN)
    return F.when(text.rlike(maybe or pattern), let(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), lambda f: F.when(F.size(f) > 0, places(f)).otherwise(none))).otherwise(none)


def luhn(digits: Column) -> Column:
    """Whether a string of at most 19 digits passes the Luhn test."""
    n = F.char_length(digits)
    total = F.aggregate(F.sequence(F.lit(1), F.greatest(n, F.lit(1))), F.lit(0), lambda acc, i: acc + F.when(
        (n - i) % 2 == 1, F.element_at(F.array(*map(F.lit, (0, 2, 4, 6, 8, 1, 3, 5, 7, 9))), F.substring(digits, i, F.lit(1)).try_cast("int") + 1)).otherwise(
        F.substring(digits, i, F.lit(1)).try_cast("int")))
    return total % 10 == 0


def _valid(kind: str, found: Column) -> Column:
    digits = F.regexp_replace(found, "[^0-9]", "")
    if kind == "ip":
        return F.forall(F.split(found, r"\."), lambda p: F.coalesce(p.try_cast("bigint") <= 255, F.lit(False)))
    if kind == "card":
        return F.char_length(digits).between(14, 19) & luhn(digits)
    return F.char_length(digits).between(10, 15)


def base_spans(text: Column, kind: str) -> Column:
    """Spans of one fixed kind."""
    spans = find_all(text, PATTERNS[kind], _MAYBE[kind])
    return spans if kind == "email" else F.filter(spans, lambda s: _valid(kind, s["found"]))


def _shape(value: Column) -> Column:
    """Class of a value: digits and their number, or another make-up and its length."""
    digits = F.char_length(F.regexp_replace(value, "[^0-9]", "")).cast("string")
    return F.when(value.rlike("@|(?i)\\bdot\\b"), F.lit("a")).when(value.rlike(r"^[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+$"), F.lit("i")).when(
        ~value.rlike("[A-Za-z]"), F.concat(F.lit("d"), digits)).otherwise(F.concat(F.lit("m"), F.char_length(value).cast("string")))


def _contexts(text: Column, start: Column, end: Column, value: Column) -> Column:
    """Lexical patterns of an entity: one and two words before it and after it, with what stands between; null where there are fewer."""
    plain = lambda c: F.regexp_replace(F.regexp_replace(F.lower(c), "[0-9]", "0"), rf"[{_WS}]+", " ")
    before = plain(F.substring(text, F.greatest(start - 99, F.lit(1)).cast("int"), F.least(start, F.lit(100).cast("bigint")).cast("int")))
    after = plain(F.substring(text, (end + 1).cast("int"), F.lit(100)))
    word = r"[^ ]*\p{L}[^ ]*"

    def made(side: str, c: Column, one: str, two: str) -> Column:
        a, b = F.regexp_extract(c, one, 1), F.regexp_extract(c, two, 1)
        return F.array(F.when(a != "", F.concat(F.lit(f"{side}1:"), a, F.lit("\x1f"), _shape(value))), F.when(b != "", F.concat(F.lit(f"{side}2:"), b)))

    left = let(before, lambda c: made("l", c, rf"(?:^| )({word}[^\p{{L}}]*)$", rf"(?:^| )({word} (?:[^\p{{L}}]* )?{word}[^\p{{L}}]*)$"))
    right = let(after, lambda c: made("r", c, rf"^([^\p{{L}}]* {word})(?: |$)", rf"^([^\p{{L}}]* {word} (?:[^\p{{L}}]* )?{word})(?: |$)"))
    return F.array_compact(F.concat(left, right))


def score_graph(edges: DataFrame, rounds: int = ROUNDS, min_support: int = MIN_SUPPORT, confident: float = CONFIDENT) -> DataFrame:
    """Confident patterns (pattern, kind, confidence) of the graph ``edges`` (pattern, value, kind or null for unknown)."""
    links = Staged(edges.groupBy("pattern", "value").agg(F.max("kind").alias("kind")), "pattern-graph")
    known = Staged(links.df.where("kind is not null").groupBy("value").agg(F.max("kind").alias("as")), "known")
    best = None
    for _ in range(rounds):
        seen = links.df.join(known.df, "value", "left")
        per_kind = seen.groupBy("pattern").agg(
            F.count("*").alias("n"), *[F.count_if(F.col("as") == k).alias(k) for k in ALL_KINDS])
        kind_of = F.array_max(F.array(*[F.struct(F.col(k).alias("n"), F.lit(-i).alias("i"), F.lit(k).alias("kind")) for i, k in enumerate(ALL_KINDS)]))
        scored = per_kind.withColumn("b", kind_of).select(
            "pattern", F.col("b.kind").alias("kind"), (F.col("b.n") / (F.col("n") + 1)).alias("confidence"), F.col("b.n").alias("support"))
        new = Staged(scored.where((F.col("support") >= min_support) & (F.col("confidence") >= confident)).select("pattern", "kind", "confidence"), "patterns")
        if best is not None:
            best.drop()
        best = new
        risen = links.df.join(best.df.withColumnRenamed("kind", "as"), "pattern").groupBy("value", "as").agg(
            F.product(1 - F.col("confidence")).alias("miss")).where(F.col("miss") <= 1 - confident + EQUAL)
        grown = Staged(known.df.select("value", "as").unionByName(risen.select("value", "as")).groupBy("value").agg(F.max("as").alias("as")), "known")
        known.drop()
        known = grown
    known.drop()
    links.drop()
    return best.df


def candidates(text: Column) -> Column:
    """Places that may hold an identifier: (start, end, found)."""
    n_digits = lambda s: F.char_length(F.regexp_replace(s["found"], "[^0-9]", ""))
    mixed = F.transform(find_all(text, _MIXED, "[0-9]"), lambda s: F.struct(s["start"].alias("start"), (s["start"] + F.char_length(F.rtrim(s["found"], F.lit(".:")))).alias("end"),
                                                                           F.rtrim(s["found"], F.lit(".:")).alias("found")))
    mixed = F.filter(mixed, lambda s: (F.char_length(s["found"]) >= 8) & (n_digits(s) >= 2))
    runs = F.filter(find_all(text, _DIGITS, r"[0-9][().\x20/-]{0,2}[0-9][().\x20/-]{0,2}[0-9]"), lambda s: ~s["found"].rlike("[A-Za-z_]$") & (n_digits(s) >= 6))
    spelt = find_all(text, _SPELT, r"(?i)[\[(\x20]dot[\])\x20]")
    return F.concat(mixed, runs, spelt)


def extract(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", rounds: int = ROUNDS,
            min_support: int = MIN_SUPPORT, confident: float = CONFIDENT, seeds: Column | None = None) -> DataFrame:
    """(doc_id, base, added) of every row: arrays of (start, kind number, end), sorted.

    ``seeds`` may limit, by the column ``value``, the entities that count as known at the start; it changes no span of the fixed kinds.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select(F.col(f"`{id_col}`").alias("doc_id"), F.coalesce(F.col(f"`{text_col}`"), F.lit("")).alias("text"))
    place = lambda k: lambda s: F.struct(s["start"].alias("start"), F.lit(k).alias("kind"), s["end"].alias("end"), s["found"].alias("found"))
    spans = F.concat(*[F.transform(base_spans(text, kind), place(k)) for k, kind in enumerate(KINDS)])
    marked = rows.withColumn("base", spans).withColumn("free", F.filter(F.transform(candidates(F.col("text")), place(-1)), lambda s: ~F.exists(
        F.col("base"), lambda b: (b["start"] < s["end"]) & (s["start"] < b["end"]))))
    assigned = lambda s: F.substring(F.col("text"), F.greatest(s["start"] - 2, F.lit(1)).cast("int"), F.least(s["start"], F.lit(3).cast("bigint")).cast("int")).rlike(_ASSIGNED)
    secret = lambda s: F.when((s["kind"] < 0) & s["found"].rlike(_KEY) & assigned(s), F.lit(len(KINDS))).otherwise(s["kind"])
    context = lambda a: F.transform(a, lambda s: F.struct(s["start"].alias("start"), secret(s).alias("kind"), s["end"].alias("end"),
                                                          F.lower(s["found"]).alias("value"), _contexts(F.col("text"), s["start"], s["end"], s["found"]).alias("patterns")))
    found = Staged(marked.select("doc_id", F.when(F.size("base") + F.size("free") > 0, F.sha2("text", 256)).alias("content"),
                                 context(F.col("base")).alias("base"), context(F.col("free")).alias("free")), "entities").df
    names = F.array(*map(F.lit, ALL_KINDS))
    one = found.select(F.explode(F.concat("base", "free")).alias("e")).select(F.col("e.value").alias("value"), F.col("e.kind").alias("k"), F.explode("e.patterns").alias("pattern"))
    starts = F.col("k") >= 0 if seeds is None else (F.col("k") >= 0) & seeds
    patterns = score_graph(one.select("pattern", "value", F.when(starts, F.element_at(names, F.col("k") + 1)).alias("kind")), rounds, min_support, confident)
    kind_number = (F.array_position(names, F.col("kind")) - 1).cast("int")
    here = found.where(F.size("free") > 0).select("doc_id", "content", F.explode("free").alias("e")).select(
        "doc_id", "content", F.struct("e.start", "e.end").alias("at"), F.col("e.kind").alias("fixed"), F.lower(F.col("e.value")).alias("value"), F.explode_outer("e.patterns").alias("pattern"))
    best = F.max(F.struct("confidence", (-F.col("k")).alias("minus"))).alias("best")
    learnt = here.join(patterns.select(F.col("pattern").alias("p"), "confidence", kind_number.alias("k")), F.col("pattern") == F.col("p"), "left").groupBy(
        "doc_id", "content", "at").agg(F.max("fixed").alias("fixed"), F.max("value").alias("value"), best)
    if seeds is not None:  # a seed that is held out must be found by its patterns
        learnt = learnt.withColumn("fixed", F.when(seeds, F.col("fixed")).otherwise(F.lit(-1)))
    kind = F.when(F.col("fixed") >= 0, F.col("fixed")).otherwise(-F.col("best.minus"))
    added = learnt.where((F.col("fixed") >= 0) | F.col("best.confidence").isNotNull()).groupBy(F.col("doc_id").alias("__id"), F.col("content").alias("__content")).agg(
        F.collect_set(F.struct(F.col("at.start").alias("start"), kind.cast("int").alias("kind"), F.col("at.end").alias("end"))).alias("added"))
    slim = F.transform("base", lambda s: F.struct(s["start"].alias("start"), s["kind"].alias("kind"), s["end"].alias("end")))
    joined = found.select("doc_id", "content", F.array_sort(slim).alias("base")).join(
        added, F.col("doc_id").eqNullSafe(F.col("__id")) & (F.col("content") == F.col("__content")), "left")
    empty = F.array().cast("array<struct<start:bigint,kind:int,end:bigint>>")
    return joined.select("doc_id", "base", F.array_sort(F.coalesce("added", empty)).alias("added"))


def written(spans: Column) -> Column:
    """Spans as kind:start:end, comma-joined."""
    names = F.array(*map(F.lit, ALL_KINDS))
    return F.concat_ws(",", F.transform(spans, lambda s: F.concat_ws(":", F.element_at(names, s["kind"] + 1), s["start"].cast("string"), s["end"].cast("string"))))


def count_of(spans: Column, kind: str) -> Column:
    return F.size(F.filter(spans, lambda s: s["kind"] == ALL_KINDS.index(kind))).cast("bigint")
