"""Personal data by patterns of form and of context (DataFrame and SQL functions only).

Four kinds have a form of their own: email, ip, card and phone.  Beyond those,
every token of identifier shape (six characters or more, a digit among them) is
an instance, and its surroundings give lexical patterns: the word before it with
all signs between, the same with the signs behind it, and the two words before
it.  Seeds are instances that overlap a span of form, or are keys of form (32
letters and digits or more).  They induce the patterns: a pattern's score is the
mean confidence of its distinct instances, damped for few of them; an instance's
confidence is one for a seed, else the best score among its patterns.  Scores
are worked out over the pattern-instance graph of the whole corpus for a few
rounds; instances under patterns that end above the threshold are added.

Positions count code points.  Matches are found by splitting a text at them, so
that the lengths of what lies between and of what matched give every position;
they are summed over chunks of matches, so that long texts cost little more than
linear time.  Loops in the patterns are possessive or over single characters, so
that long runs cost linear time and no stack.  A context is a window of CONTEXT
characters.

Results by case: null counts as empty and has no spans, and stays null when
masked; ids play no part in finding spans, so rows with null or repeated ids are
treated as any others; repeated rows get equal values each; a text that very
many rows share is handled apart; of patterns with equal scores all count; other
columns are kept as they are; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridrounds.llm import common

# The four forms, in the order in which their spans are listed.
_LOCAL = "[A-Za-z0-9._%+-]"
FORMS = {
    "email": rf"(?:(?<!{_LOCAL})|\G){_LOCAL}++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:(?<![0-9])|\G)[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"(?=(?:[0-9][\x20-]?){15}[0-9])[0-9]++(?:[\x20-][0-9]++)*+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
NEEDS = {"email": "@", "ip": ".", "card": None, "phone": "+"}
_SHAPED = "[A-Za-z0-9+/_.@-]"
INSTANCE = rf"(?<!{_SHAPED})(?=[A-Za-z+/_.@-]*+[0-9]){_SHAPED}{{6,}}+"
SEED = r"^(?=.*[0-9])(?=.*[A-Za-z])[A-Za-z0-9+/_-]{32,}$"
CONTEXT, CHUNK = 48, 256
SPAN = "array<struct<start:int,stop:int>>"
ADDED = "identifier"


def _valid(kind: str, hit: Column) -> Column:
    digits = F.regexp_replace(hit, "[^0-9]", "")
    if kind == "ip":
        bare = lambda x: F.regexp_replace(x, "^0+", "")
        return F.forall(F.split(hit, r"\."), lambda x: (F.length(bare(x)) <= 3) & (F.coalesce(bare(x).try_cast("int"), F.lit(0)) <= 255))
    if kind == "card":
        number = F.split(F.reverse(digits), "")
        luhn = F.aggregate(
            F.transform(number, lambda d, i: F.when(i % 2 == 0, d.try_cast("int")).otherwise((2 * d.try_cast("int")) % 10 + F.floor(d.try_cast("int") / 5).cast("int"))),
            F.lit(0), lambda a, x: a + F.coalesce(x, F.lit(0)),
        )
        return F.length(digits).between(16, 19) & (luhn % 10 == 0)
    if kind == "phone":
        return F.length(digits).between(8, 15)
    return F.lit(True)


def _located(text: Column, pattern: str, valid, item: str, make) -> Column:
    """Matches of a pattern with their positions, as an array of `item`; make(hit, start, stop, gap before, gap behind) builds an element."""
    gaps, hits = F.split(text, pattern, -1), F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    none = F.array().cast(f"array<{item}>")

    def within(gaps: Column, hits: Column) -> Column:
        steps = F.zip_with(gaps, hits, lambda g, h: F.length(g) + F.length(F.coalesce(h, F.lit(""))))
        chunks = F.sequence(F.lit(0), F.floor((F.size(hits) - 1) / CHUNK).cast("int"))

        def next_chunk(state: Column, c: Column) -> Column:
            width = F.aggregate(F.slice(steps, c * CHUNK + 1, CHUNK), F.lit(0), lambda a, x: a + x)
            return F.struct((state["at"] + width).alias("at"), F.concat(state["starts"], F.array(state["at"])).alias("starts"))

        starts = F.aggregate(chunks, F.struct(F.lit(0).alias("at"), F.array().cast("array<int>").alias("starts")), next_chunk, lambda s: s["starts"])

        def of_chunk(begin: Column, c: Column) -> Column:
            mine = F.transform(F.slice(hits, c * CHUNK + 1, CHUNK), lambda h, i: F.struct(F.element_at(gaps, c * CHUNK + i + 1).alias("gap"), h.alias("hit"), F.element_at(gaps, c * CHUNK + i + 2).alias("behind")))

            def step(state: Column, x: Column) -> Column:
                start = state["at"] + F.length(x["gap"])
                stop = start + F.length(x["hit"])
                return F.struct(stop.alias("at"), F.when(valid(x["hit"]), F.concat(state["found"], F.array(make(x["hit"], start, stop, x["gap"], x["behind"])))).otherwise(state["found"]).alias("found"))

            return F.aggregate(mine, F.struct(begin.alias("at"), none.alias("found")), step, lambda s: s["found"])

        return F.flatten(F.transform(starts, of_chunk))

    # names for the two arrays, which are used many times: one element is transformed
    both = F.array(F.struct(gaps.alias("gaps"), hits.alias("hits")))
    return F.element_at(F.transform(both, lambda x: F.when(F.size(x["hits"]) > 0, within(x["gaps"], x["hits"])).otherwise(none)), 1)


def form_spans(text: Column, kind: str) -> Column:
    """Spans of one of the four kinds in a text, leftmost and non-overlapping."""
    found = _located(text, FORMS[kind], lambda h: _valid(kind, h), "struct<start:int,stop:int>", lambda h, a, b, before, behind: F.struct(a.alias("start"), b.alias("stop")))
    may = text.rlike("[0-9]") if kind != "email" else F.lit(True)
    if NEEDS[kind]:
        may &= text.contains(NEEDS[kind])
    return F.when(may, found).otherwise(F.array().cast(SPAN))


def patterns_of(before: Column, behind: Column) -> Column:
    """Lexical patterns of an instance, by the text before and behind it; digits are all alike, white space is one space."""

    def plain(x: Column) -> Column:
        return F.regexp_replace(F.regexp_replace(F.lower(x), r"\s+", " "), "[0-9]", "0")

    window, signs = F.right(before, F.lit(CONTEXT)), plain(F.regexp_extract(F.left(behind, F.lit(4)), r"^[^\p{L}\s]{0,3}+", 0))
    one = plain(F.regexp_extract(window, r"(?<!\p{L})\p{L}[\p{L}_-]*+[^\p{L}]*+$", 0))
    two = plain(F.regexp_extract(window, r"(?<!\p{L})\p{L}[\p{L}_-]*+[^\p{L}]++\p{L}[\p{L}_-]*+[^\p{L}]*+$", 0))
    found = F.array(F.concat(F.lit("1:"), one), F.concat(F.lit("s:"), one, F.lit("_"), signs), F.when(two != "", F.concat(F.lit("2:"), two)))
    return F.when(one != "", F.filter(found, lambda x: x.isNotNull())).otherwise(F.array().cast("array<string>"))


def instances(text: Column) -> Column:
    """Tokens of identifier shape: value, span and patterns."""
    item = "struct<value:string,start:int,stop:int,patterns:array<string>>"

    def make(hit: Column, begin: Column, stop: Column, before: Column, behind: Column) -> Column:
        value = F.regexp_replace(hit, r"[^A-Za-z0-9]+$", "")
        return F.struct(value.alias("value"), begin.alias("start"), (begin + F.length(value)).cast("int").alias("stop"), patterns_of(before, F.concat(F.substring(hit, F.length(value) + 1, F.lit(4)), behind)).alias("patterns"))

    return F.when(text.rlike("[0-9]"), _located(text, INSTANCE, lambda h: F.regexp_replace(h, r"[^A-Za-z0-9]+$", "").rlike(f"^(?=.*[0-9]){_SHAPED}{{6,}}"), item, make)).otherwise(F.array().cast(f"array<{item}>"))


def mark_of(text: Column) -> Column:
    """Digest of a text; null counts as empty."""
    return F.unhex(F.md5(F.coalesce(text.cast("string"), F.lit("")).cast("binary")))


def located(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, mark (of the text), the four kinds' spans and the instances: one pass over the texts, all that later steps need."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), text.alias("text")).select(
        "doc_id", mark_of(F.col("text")).alias("mark"), *(form_spans(F.col("text"), k).alias(k) for k in FORMS), instances(F.col("text")).alias("instances")
    )


def _overlaps(spans: Column, start: Column, stop: Column) -> Column:
    return F.exists(spans, lambda s: (s["start"] < stop) & (start < s["stop"]))


def bootstrap(found: DataFrame, rounds: int = 3, threshold: float = 0.75) -> DataFrame:
    """Patterns that mark personal data, with their scores and instances, from the pattern-instance graph of a located table."""
    each = found.filter(F.size("instances") > 0).select(F.concat(*FORMS).alias("spans"), F.explode("instances").alias("c"))
    seeds = each.select("c.value", F.explode("c.patterns").alias("pattern"), (F.col("c.value").rlike(SEED) | _overlaps(F.col("spans"), F.col("c.start"), F.col("c.stop"))).cast("int").alias("seed"))
    graph = common.pinned(seeds.groupBy("pattern", "value").agg(F.max("seed").alias("seed")))
    confidence = graph.withColumn("confidence", F.col("seed").cast("double"))
    for k in range(rounds):
        patterns = confidence.groupBy("pattern").agg((F.sum("confidence") / (F.count("*") + 1)).alias("score"), F.count("*").alias("instances"))
        if k == rounds - 1:
            return common.pinned(patterns.filter(F.col("score") >= threshold))
        best = graph.join(patterns.filter(F.col("score") >= threshold / 2), "pattern").groupBy("value").agg(F.max("score").alias("best"))
        confidence = common.pinned(graph.join(best, "value", "left").withColumn("confidence", F.when(F.col("seed") == 1, F.lit(1.0)).otherwise(F.coalesce("best", F.lit(0.0)))))
    raise ValueError("rounds must be positive")


def added_spans(found: DataFrame, patterns: DataFrame) -> DataFrame:
    """mark, rows (with that text) and the spans that patterns add, clear of the forms' spans, for every text that gets any."""
    texts = found.filter(F.size("instances") > 0).groupBy("mark").agg(F.count("*").alias("rows"), F.first(F.concat(*FORMS)).alias("spans"), F.first("instances").alias("instances"))
    each = texts.select("mark", "rows", "spans", F.explode("instances").alias("c")).filter(~_overlaps(F.col("spans"), F.col("c.start"), F.col("c.stop")))
    good = each.select("mark", "rows", "c.start", "c.stop", F.explode("c.patterns").alias("pattern")).join(patterns.select("pattern"), "pattern")
    return common.pinned(good.groupBy("mark").agg(F.max("rows").alias("rows"), F.array_sort(F.collect_set(F.struct("start", "stop"))).alias(ADDED)))


def learned(docs: DataFrame, rounds: int = 3, threshold: float = 0.75) -> tuple[DataFrame, DataFrame, DataFrame]:
    """The located rows of docs, the patterns learned from them, and the spans that those add."""
    found = common.pinned(located(docs))
    patterns = bootstrap(found, rounds, threshold)
    return found, patterns, added_spans(found, patterns)


def with_spans(docs: DataFrame, rounds: int = 3, threshold: float = 0.75) -> DataFrame:
    """doc_id and the spans of every kind, added ones included; rows without instances take no part in the join."""
    found, _, added = learned(docs, rounds, threshold)
    kept = ["doc_id", "mark", *FORMS]
    some = found.filter(F.size("instances") > 0).select(*kept)
    joined = common.join_heavy(some, added, "mark", "rows", found.count()).select(*kept, ADDED)
    empty = F.array().cast(SPAN)
    return joined.withColumn(ADDED, F.coalesce(ADDED, empty)).unionByName(found.filter(F.size("instances") == 0).select(*kept, empty.alias(ADDED))).drop("mark")


def _listed(kinds: list[str]) -> Column:
    def of(kind: str) -> Column:
        return F.transform(kind, lambda s: F.concat_ws(":", F.lit(kind), s["start"].cast("string"), s["stop"].cast("string")))

    return F.array_join(F.concat(*map(of, kinds)), ",")


def find_personal_data(docs: DataFrame, rounds: int = 3, threshold: float = 0.75) -> DataFrame:
    """Per document: counts of the four kinds, digest of their spans, and all spans."""
    spans = with_spans(docs, rounds, threshold)
    return spans.select("doc_id", *(F.size(k).cast("long").alias(f"n_{k}") for k in FORMS), F.sha2(F.encode(_listed(list(FORMS)), "utf-8"), 256).alias("base_sha256"), _listed([*FORMS, ADDED]).alias("spans"))


def mask(text: Column, spans: dict[str, Column]) -> Column:
    """The text with every span replaced by its kind in angle brackets; of overlapping spans the first one counts."""

    def tagged(kind: str) -> Column:
        return F.transform(spans[kind], lambda s: F.struct(s["start"].alias("start"), s["stop"].alias("stop"), F.lit(f"<{kind.upper()}>").alias("tag")))

    every = F.array_sort(F.concat(*map(tagged, spans)))
    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("parts"))

    def step(state: Column, s: Column) -> Column:
        inside = s["start"] < state["at"]
        parts = F.concat(state["parts"], F.array(F.substring(text, state["at"] + 1, s["start"] - state["at"]), s["tag"]))
        return F.struct(F.greatest(state["at"], s["stop"]).alias("at"), F.when(inside, state["parts"]).otherwise(parts).alias("parts"))

    return F.aggregate(every, start, step, lambda s: F.concat(F.array_join(s["parts"], ""), F.substring(text, s["at"] + 1, F.length(text))))


def mask_documents(docs: DataFrame, rounds: int = 3, threshold: float = 0.75) -> DataFrame:
    """The rows of docs, their columns unchanged but for masked texts.

    Spans of form are found and masked in the row itself; for added ones, only texts with a token of identifier shape
    take part in a join.
    """
    found, _, added = learned(docs, rounds, threshold)
    text = F.col("__row.text")
    rows = docs.select(F.struct("*").alias("__row"))
    shaped = F.coalesce(text.cast("string").rlike("[0-9]") & text.cast("string").rlike(INSTANCE), F.lit(False))
    some = common.join_heavy(rows.filter(shaped).withColumn("mark", mark_of(text)), added, "mark", "rows", found.count()).select("__row", ADDED)
    every = some.unionByName(rows.filter(~shaped).withColumn(ADDED, F.lit(None).cast(SPAN)))
    found_here = F.struct(*(form_spans(text.cast("string"), k).alias(k) for k in FORMS), F.coalesce(F.col(ADDED), F.array().cast(SPAN)).alias(ADDED))
    kinds = [*FORMS, ADDED]

    def masked(spans: Column) -> Column:
        return F.when(F.size(F.concat(*(spans[k] for k in kinds))) == 0, text).otherwise(mask(text, {k: spans[k] for k in kinds}))

    # one element is transformed, so that its spans are worked out once
    shown = F.when(text.isNull(), text).otherwise(F.element_at(F.transform(F.array(found_here), masked), 1))
    return every.select(*(shown.alias("text") if c == "text" else F.col(f"__row.`{c}`").alias(c) for c in docs.columns))
