"""Operator 9: personal data, by plain patterns and bootstrapped contexts.

DataFrame functions only. The plain patterns give the base spans, which are the
seeds. Seeds, and other tokens with a digit, are instances of lexical patterns: the
two words to their left, the two to their right, the words on both sides, and the
word to their left with the token's shape; all in lower case. Patterns and
instances form a graph that is scored in rounds until no score moves:

    trust(pattern) = P / (P + N + 1)
    score(instance) = 1 - product of (1 - trust) over its patterns

P sums the scores of the pattern's distinct instances, seeds at 1 and others at
half their score; N counts instances known not to identify anyone (short plain
numbers, addresses and card numbers that fail their check). Unseen instances
thus count neither for nor against a context. Scores start at nought and only
rise, so the rounds end. Patterns of at least ``least_score`` with ``least_known``
distinct seeds report their other instances.

Positions count code points, ends are exclusive. A word of over 100 characters, or
white space of over 20, is no context. Tokens without a digit, such as names, are
no instances. Defined results: null text is the empty text; repeated rows are
kept; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from roadmatch.llm.common import documents, removed, stored, text_of
from roadmatch.llm.common import written as written_out

#: Kinds in the order in which they are listed; the last is what contexts find.
KINDS = ("email", "ip", "card", "phone", "context")
# The base patterns. Runs are possessive and begin at a run's first character or
# where the last match ended, which finds the same spans and can't backtrack far.
EMAIL = r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
IP = r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++"
CARD = r"[0-9](?:[\x20-]?[0-9])++"
PHONE = r"\+[0-9][\x20().0-9-]+[0-9]"
#: A token with a digit that begins with a letter, a digit, + or #.
TOKEN = r"(?<=[\x20\x09-\x0D])(?=[^0-9\x20\x09-\x0D]*+[0-9])[A-Za-z0-9+#][^\x20\x09-\x0D]*+"

LEAST_SCORE = 0.8
LEAST_KNOWN = 3
#: Characters of a token that may be an instance; a change of scores below which the rounds end, and their most.
LEAST_CHARS = 4
STILL = 1e-3
MOST_ROUNDS = 50
#: ASCII white space and others, for words beside a token within a window of characters.
SPACE, OTHER, WINDOW = r"[\x20\x09-\x0D]", r"[^\x20\x09-\x0D]", 256
LEFT = rf"(?:^|{SPACE})({OTHER}{{1,100}}){SPACE}{{1,20}}({OTHER}{{1,100}}){SPACE}{{1,20}}$"
RIGHT = rf"^[^A-Za-z0-9\x20\x09-\x0D]*+{SPACE}{{1,20}}({OTHER}{{1,100}})(?:{SPACE}{{1,20}}({OTHER}{{1,100}}))?+(?:{SPACE}|$)"
#: Numbers that identify no one, in lower case.
PLAIN_NUMBER = r"^[0-9]{1,4}([.,][0-9]{1,3})?$"


def spans(text: Column, pattern: str) -> Column:
    """array<struct<start int, match string>> of the leftmost non-overlapping matches.

    Matches are put between two marks; the lengths of the parts give positions.
    """
    parts = F.split(F.regexp_replace(text, pattern, "\u0001$0\u0002"), "\u0001")
    first = F.struct(F.length(F.element_at(parts, 1)).alias("at"), F.expr("CAST(array() AS array<struct<start:int,match:string>>)").alias("found"))

    def step(acc: Column, part: Column) -> Column:
        found = F.struct(acc["at"].alias("start"), F.substring_index(part, "\u0002", 1).alias("match"))
        return F.struct((acc["at"] + F.length(part) - 1).alias("at"), F.concat(acc["found"], F.array(found)).alias("found"))

    return F.aggregate(F.slice(parts, 2, F.size(parts)), first, step, lambda acc: acc["found"])


def digits(match: Column) -> Column:
    return F.regexp_replace(match, "[^0-9]", "")


def luhn(number: Column) -> Column:
    """Whether digits pass the check sum."""
    each = F.transform(F.split(F.reverse(number), ""), lambda d, i: F.when(i % 2 == 0, d.cast("int")).otherwise(d.cast("int") * 2 - F.when(d.cast("int") > 4, 9).otherwise(0)))
    return F.aggregate(each, F.lit(0), lambda a, x: a + F.coalesce(x, F.lit(0))) % 10 == 0


def valid(kind: str, match: Column) -> Column:
    if kind == "ip":  # a part of over nine digits is too large whatever its value
        return F.forall(F.split(match, r"\."), lambda x: F.regexp_replace(x, "^0+(?=[0-9])", "").rlike("^([0-9]|[1-9][0-9]|1[0-9][0-9]|2[0-4][0-9]|25[0-5])$"))
    if kind == "card":
        return F.length(digits(match)).between(14, 19) & luhn(digits(match))
    if kind == "phone":
        return F.length(digits(match)).between(10, 15)
    return F.lit(True)


def passing(kind: str):
    return lambda s: valid(kind, s["match"])


def placed(kind: int):
    return lambda s: F.struct(s["start"].alias("start"), F.lit(kind).alias("kind"), (s["start"] + F.length(s["match"])).alias("end"))


def base_spans(docs: DataFrame, keep: list[str]) -> DataFrame:
    """keep columns, t (text without the marks) and base: array of (start, kind number, end), sorted."""
    t = F.translate(text_of(), "\u0001\u0002", "\u0003\u0003")
    rows = docs.select(*keep, t.alias("t"))
    has_digit = F.col("t").rlike("[0-9]")
    empty = F.expr("CAST(array() AS array<struct<start:int,kind:int,end:int>>)")
    found = []
    for i, (kind, pattern, may) in enumerate((("email", EMAIL, F.contains("t", F.lit("@"))), ("ip", IP, has_digit), ("card", CARD, has_digit), ("phone", PHONE, F.contains("t", F.lit("+"))))):
        own = F.filter(spans(F.col("t"), pattern), passing(kind))
        made = F.transform(own, placed(i))
        found.append(F.when(may, made).otherwise(empty))
    return rows.withColumn("base", F.array_sort(F.concat(*found)))


def written(items: Column) -> Column:
    names = F.array(*map(F.lit, KINDS))
    return F.array_join(F.transform(items, lambda s: F.concat_ws(":", F.element_at(names, s["kind"] + 1), s["start"], s["end"])), ",")


def with_instances(rows: DataFrame) -> DataFrame:
    """rows with occ: base spans and other tokens with digits, each with the characters beside it."""
    trimmed = F.transform(spans(F.col("t"), TOKEN), lambda s: F.struct(s["start"].alias("start"), F.regexp_replace(s["match"], r"[^A-Za-z0-9]+$", "").alias("value")))
    apart = F.filter(trimmed, lambda s: ~F.exists("base", lambda b: (b["start"] < s["start"] + F.length(s["value"])) & (s["start"] < b["end"])))

    def instance(start: Column, value: Column, seed: bool) -> Column:
        before = F.substring(F.col("t"), F.greatest(start - (WINDOW - 1), F.lit(1)), F.least(start, F.lit(WINDOW)))
        after = F.substring(F.col("t"), start + F.length(value) + 1, F.lit(WINDOW))
        return F.struct(start.alias("start"), value.alias("value"), F.lower(before).alias("before"), F.lower(after).alias("after"), F.lit(seed).alias("seed"))

    seeds = F.transform("base", lambda b: instance(b["start"], F.substring(F.col("t"), b["start"] + 1, b["end"] - b["start"]), True))
    others = F.transform(apart, lambda s: instance(s["start"], s["value"], False))
    none = F.expr("CAST(array() AS array<struct<start:int,value:string,before:string,after:string,seed:boolean>>)")
    found = F.when(F.col("t").rlike("[0-9]"), F.concat(seeds, others)).when(F.size("base") > 0, seeds).otherwise(none)
    return rows.select("doc_key", "base", found.alias("occ"))


def shape(value: Column) -> Column:
    """Digits as 9, letters as a, runs of one sign as that sign once."""
    kinds = F.regexp_replace(F.regexp_replace(value, "[0-9]+", "9"), r"\p{L}+", "a")
    return F.regexp_replace(kinds, r"(.)\1+", "$1")


def harmless(value: Column) -> Column:
    """Whether a value that is no seed is known to identify no one."""
    number = digits(value)
    address = value.rlike(r"^[0-9]+\.[0-9]+\.[0-9]+(\.[0-9]+)?$")
    return value.rlike(PLAIN_NUMBER) | address | (value.rlike(r"^[0-9]([\x20-]?[0-9])+$") & F.length(number).between(14, 19))


def occurrences(rows: DataFrame) -> DataFrame:
    """doc_key, start, end, patterns, value, seed, harmless."""
    each = rows.select("doc_key", F.explode("occ").alias("s"))
    word = lambda side, pattern, i: F.regexp_extract(f"s.{side}", pattern, i)
    cut = each.select(
        "doc_key", "s.start", (F.col("s.start") + F.length("s.value")).alias("end"), F.lower("s.value").alias("value"), "s.seed",
        word("before", LEFT, 1).alias("l2"), word("before", LEFT, 2).alias("l1"), word("after", RIGHT, 1).alias("r1"), word("after", RIGHT, 2).alias("r2"),
    )
    of = lambda kind, *parts: F.when(
        F.forall(F.array(*parts), lambda x: (x != "") & ~x.rlike("[0-9]")), F.concat_ws(" ", F.lit(kind), *parts)
    )
    shaped = F.when((F.col("l1") != "") & ~F.col("l1").rlike("[0-9]"), F.concat_ws(" ", F.lit("s"), "l1", shape(F.col("value"))))
    found = F.array_compact(F.array(of("l", F.col("l2"), F.col("l1")), of("r", F.col("r1"), F.col("r2")), of("b", F.col("l1"), F.col("r1")), shaped))
    told = cut.select("doc_key", "start", "end", "value", "seed", (~F.col("seed") & harmless(F.col("value"))).alias("harmless"), found.alias("patterns"))
    return told.where((F.size("patterns") > 0) & (F.col("seed") | F.col("harmless") | (F.length("value") >= LEAST_CHARS)))


def trusted(graph: DataFrame, values: DataFrame) -> DataFrame:
    """pattern, trust, n_known (distinct seeds), given the instances' scores."""
    gain = F.when(F.col("seed"), 1.0).when(F.col("harmless"), 0.0).otherwise(0.5 * F.col("score"))
    sums = graph.join(values, "value").groupBy("pattern").agg(F.sum(gain).alias("p"), F.sum(F.col("harmless").cast("int")).alias("n"), F.sum(F.col("seed").cast("int")).alias("n_known"))
    return sums.select("pattern", (F.col("p") / (F.col("p") + F.col("n") + 1)).alias("trust"), "n_known")


def scored(graph: DataFrame, *, still: float = STILL, most_rounds: int = MOST_ROUNDS) -> tuple[DataFrame, DataFrame]:
    """(pattern, trust, n_known) and (value, score). graph: distinct pattern, value, seed, harmless.

    Ends when no score moved by more than ``still``; after most_rounds that is an error.
    """
    spark = graph.sparkSession
    values, path = written_out(graph.groupBy("value").agg(F.max(F.when(F.col("seed"), 1.0).otherwise(0.0)).alias("score")), "instances")
    for _ in range(most_rounds):
        patterns = trusted(graph, values)
        told = graph.join(patterns, "pattern").groupBy("value").agg(
            F.when(F.max("seed"), 1.0).when(F.max("harmless"), 0.0).otherwise(1 - F.exp(F.sum(F.log1p(-F.col("trust"))))).alias("score")
        )
        old, before = path, values
        values, path = written_out(told, "instances")
        moved = values.withColumnRenamed("score", "now").join(before, "value").agg(F.coalesce(F.max(F.abs(F.col("now") - F.col("score"))), F.lit(0.0))).first()[0]
        removed(spark, old)
        if moved <= still:
            return stored(trusted(graph, values), "patterns"), values
    raise RuntimeError(f"scores still move after {most_rounds} rounds")


def find_personal_data(docs: DataFrame, *, least_score: float = LEAST_SCORE, least_known: int = LEAST_KNOWN, hidden: Column | None = None) -> DataFrame:
    """One row a document: counts of base kinds, digest of base spans, all spans, number found by context.

    hidden: seeds (column value, lower case) that the graph must not know, to measure what contexts find again.
    """
    key = F.struct(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(text_of()).alias("h")).alias("doc_key")
    rows = stored(with_instances(base_spans(docs.select("doc_id", "text", key), ["doc_key"])), "spans")  # the only pass over the texts
    seen = occurrences(rows)
    if hidden is not None:
        seen = seen.withColumn("seed", F.col("seed") & ~hidden)
    seen = stored(seen, "contexts")
    graph = seen.select(F.explode("patterns").alias("pattern"), "value", "seed", "harmless").groupBy("pattern", "value").agg(F.max("seed").alias("seed"), F.max("harmless").alias("harmless"))
    seeds = graph.groupBy("value").agg(F.max("seed").alias("seed"), F.max("harmless").alias("harmless"))
    graph = stored(graph.select("pattern", "value").join(seeds, "value"), "graph")
    patterns, _ = scored(graph)
    good = patterns.where((F.col("trust") >= least_score) & (F.col("n_known") >= least_known)).select("pattern")
    other = seen.where("NOT seed AND NOT harmless").select("doc_key", "start", "end", F.explode("patterns").alias("pattern"))
    found = (
        other.join(good, "pattern", "left_semi").select("doc_key", F.struct("start", F.lit(KINDS.index("context")).alias("kind"), "end").alias("s"))
        .groupBy("doc_key").agg(F.collect_set("s").alias("more"))
    )
    told = rows.select("doc_key", "base").join(found, "doc_key", "left")
    every = F.array_sort(F.concat("base", F.coalesce("more", F.expr("CAST(array() AS array<struct<start:int,kind:int,end:int>>)"))))
    count = lambda i: F.size(F.filter("base", lambda s: s["kind"] == i)).cast("long")
    return told.select(
        F.col("doc_key.doc_id").alias("doc_id"),
        *(count(i).alias(f"n_{k}") for i, k in enumerate(KINDS[:4])),
        F.sha2(written(F.col("base")).cast("binary"), 256).alias("base_sha256"),
        written(every).alias("spans"),
        F.when(F.col("more").isNull(), 0).otherwise(F.size("more")).cast("long").alias("n_context"),
    )


def op9_pii_bootstrap(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find_personal_data(documents(spark, sf_dir))
