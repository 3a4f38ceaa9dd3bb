"""PII by bootstrapped contextual extraction; DataFrame operations only.

Base patterns give seed entities, and long runs of mixed letters and digits are weak seeds of a further kind, secrets. The words
before, around and after a seed and what is glued to it induce lexical patterns; patterns and the identifier-like values that
stand in the same contexts form a graph, on which confidence moves back and forth: a pattern's share of instances that are
entities of its kind, and an instance's chance of being one given all of its patterns. Instances that confident patterns
discover, and whose form suits the kind, become seeds themselves and induce further patterns; rounds go on until none is added.
They are added as further spans; a secret's shape alone is not enough for one. Base spans always stay.

Positions come from the pieces between matches, which Java's regular expressions return in step with the matches, so no text
has to be marked. Patterns are written without nested backtracking and start only where a run begins, so long runs of one
class cost linear time and no stack; places are summed up in pieces, not by lists that grow match by match.

Defined cases: null text has no spans; equal rows get equal spans; instances count once by value, so copies add no support; a
null doc_id is kept; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import drop_scratch, materialize, owning, read_table

# The kinds in order, and the base pattern of each.
KINDS = ("email", "ip", "card", "phone")
PATTERNS = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]+)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"(?<![0-9])[0-9]++(?:[\x20-][0-9]++)*+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
#: what a text must hold for a pattern to be tried
NEEDS = {"email": "@", "ip": ".", "card": "", "phone": "+"}
#: kinds in the order of spans; secrets (keys, tokens) have no base pattern, they are seeded by shape
ALL_KINDS = (*KINDS, "secret")
#: groups of digits up to the next word, else a run without blanks that holds a digit or an at sign
CANDIDATE = r"(?<!\S)(?:[+(]?[0-9][0-9().-]*+(?:\x20[0-9(][0-9().-]*+){1,8}+[,;:!?]*+(?!\S)|[^\s0-9@]*+[0-9@]\S*+)"
#: what may stand before a value inside a run: quotes, brackets, marks, and a name that ends with "=" or ":"
LEAD = r"^([(\[{<\"'#*$&%~|`]*+(?:[A-Za-z_][A-Za-z_.-]*[=:][\"']?)?)"
CORE = r"^[^\"'<>\[\]{}|#$&;,*~^`]*+"
#: pieces between the items of a list, which take over the context of its first item
SEPARATOR = r"(?i)^\s*(?:[,;/&]|and|or|und|oder|et|ou|y|o)?\s*$"
ROUNDS = 3
MIN_SEEDS = 3
MIN_CONFIDENCE = 0.8
#: what a secret's shape alone is worth; a span needs contexts as well
SHAPE_PRIOR = 0.5
#: form an instance must have for its kind, looser than the base pattern
FORMS = {
    "email": r"^[^\s@]+@[^\s@]+$", "ip": r"^[0-9a-f]*(?:[.:][0-9a-f]+){2,7}$", "card": r"^[0-9\x20-]{12,23}$", "phone": r"^[+(]?[0-9][0-9().\x20-]{5,}$",
    "secret": r"^(?=[^0-9]*[0-9])(?=[^a-z]*[a-z])[a-z0-9_+/=.~-]{12,}$",
}
_TAGGED = "array<struct<order:int,start:int,end:int,kind:string>>"
_SPAN = "struct<start:int,end:int,value:string>"
_TOKEN = "array<struct<start:int,end:int,value:string,patterns:array<string>>>"


def _digits(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def passes_luhn(digits: Column) -> Column:
    values = F.transform(F.split(F.reverse(digits), ""), lambda c, k: F.when(k % 2 == 0, c.cast("int")).otherwise(c.cast("int") * 2))
    return F.aggregate(F.transform(values, lambda v: F.when(v > 9, v - 9).otherwise(v)), F.lit(0), lambda a, v: a + v) % 10 == 0


def is_valid(kind: str, value: Column) -> Column:
    if kind == "ip":
        part = "0*(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[0-9]?[0-9])"
        return value.rlike(rf"^{part}(?:\.{part}){{3}}$")
    if kind == "card":
        digits = _digits(value)
        # the digits are checked only where their number fits
        return F.when(F.length(digits).between(16, 19), passes_luhn(digits)).otherwise(False)
    if kind == "phone":
        return F.length(_digits(value)).between(8, 15)
    return F.lit(True)


def let(value: Column, body) -> Column:
    """body(value), with value computed once however often body reads it."""
    return F.element_at(F.transform(F.array(value), body), 1)


def running_sums(values: Column) -> Column:
    """Sums of an array of ints up to each place. Sums of about sqrt(n) pieces of sqrt(n) values are run one by one and then
    moved, so an array of n values costs n * sqrt(n) and not the square that one growing list would cost."""
    none = F.array().cast("array<int>")
    last = lambda a: F.coalesce(F.try_element_at(a, F.lit(-1)), F.lit(0))
    grow = lambda a, x: F.concat(a, F.array(last(a) + x))

    def moved(parts: Column) -> Column:
        ends = F.aggregate(parts, none, lambda a, part: grow(a, last(part)))
        return let(ends, lambda e: F.flatten(F.transform(parts, lambda part, k: F.transform(part, lambda x: x + F.when(k > 0, F.get(e, k - 1)).otherwise(0)))))

    def cut(v: Column) -> Column:
        step = F.ceil(F.sqrt(F.size(v))).cast("int")
        firsts = F.sequence(F.lit(0), F.floor((F.size(v) - 1) / step).cast("int"))
        return F.transform(firsts, lambda k: F.aggregate(F.slice(v, k * step + 1, step), none, grow))

    return F.when(F.size(values) > 0, let(values, lambda v: let(cut(v), moved))).otherwise(none)


def _matches(text: Column, pattern: str, body) -> Column:
    """body over the array of (m: match, p: text since the match before, end: its end in code points) and over all pieces."""
    pieces = F.split(text, pattern, -1)

    def with_ends(found: Column, parts: Column) -> Column:
        both = F.arrays_zip(found.alias("m"), F.slice(parts, 1, F.size(found)).alias("p"))
        ends = running_sums(F.transform(both, lambda x: F.length(x["p"]) + F.length(x["m"])))
        zipped = F.zip_with(both, ends, lambda x, e: F.struct(x["m"].alias("m"), x["p"].alias("p"), e.alias("end")))
        return let(zipped, lambda rows: body(rows, parts))

    return let(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), lambda found: F.when(F.size(found) > 0, let(pieces, lambda parts: with_ends(found, parts))))


def located(text: Column, pattern: str) -> Column:
    """Array of (start, end, value) of all matches, in code points."""
    span = lambda x: F.struct((x["end"] - F.length(x["m"])).alias("start"), x["end"].alias("end"), x["m"].alias("value"))
    return F.coalesce(_matches(text, pattern, lambda rows, _: F.transform(rows, span)), F.array().cast(f"array<{_SPAN}>"))


def base_spans(kind: str, text: str = "text") -> Column:
    found = F.filter(located(F.col(text), PATTERNS[kind]), lambda s: is_valid(kind, s["value"]))
    none = F.array().cast(f"array<{_SPAN}>")
    need = NEEDS[kind]
    there = F.contains(F.col(text), F.lit(need)) if need else F.col(text).rlike("[0-9]")
    return F.coalesce(F.when(there, found), none)


def _contexts(lead: Column, before: Column, after: Column) -> Column:
    """Lexical patterns of a value: the last two words and the last word before it, with what is glued to it, the words around
    it, and the two words after it."""
    one = F.regexp_extract(before, r"(\S+)\s+$", 1)
    two = F.regexp_extract(before, r"(\S+\s+\S+)\s+$", 1)
    then = F.regexp_extract(after, r"^\S*\s+(\S+)", 1)
    thens = F.regexp_extract(after, r"^\S*\s+(\S+\s+\S+)", 1)
    some = lambda held, name, *parts: F.when(held, F.concat(F.lit(name), *parts))
    glued = (F.length(one) > 0) | (F.length(lead) > 1)
    made = F.array(
        some(F.length(two) > 0, "2 ", two, F.lit(" "), lead), some(glued, "1 ", one, F.lit(" "), lead),
        some((F.length(one) > 0) & (F.length(then) > 0), "m ", one, F.lit(" "), lead, F.lit(" _ "), then), some(F.length(thens) > 0, "a ", thens),
    )
    return F.array_compact(made)


def candidates(text: str = "text") -> Column:
    """Identifier-like values with their lexical patterns: start, end, value, patterns. An item of a list that follows another
    one has the words before the list as its context."""

    def described(rows: Column, pieces: Column) -> Column:
        def own(k: Column) -> Column:
            """Whether row k has a context of its own: it is the first, or no separator of a list stands before it."""
            piece, ahead = F.get(rows, k)["p"], F.get(rows, k - 1)["m"]
            listed = piece.rlike(SEPARATOR) & (ahead.rlike(r"[,;/&]$") | piece.rlike(r"\S"))
            return F.when((k > 0) & listed, 0).otherwise(1)

        def token(x: Column, k: Column, nth: Column, heads: Column) -> Column:
            lead = F.regexp_extract(x["m"], LEAD, 1)
            rest = F.substring(x["m"], F.length(lead) + 1, F.length(x["m"]))
            core = F.regexp_replace(F.regexp_extract(rest, CORE, 0), r"[.:!?)]+$", "")
            start = x["end"] - F.length(rest)
            before = F.get(rows, F.get(heads, F.get(nth, k) - 1))["p"]
            patterns = _contexts(F.lower(lead), F.lower(before), F.lower(F.concat(F.lit("x"), F.get(pieces, k + 1))))
            return F.struct(start.alias("start"), (start + F.length(core)).alias("end"), core.alias("value"), patterns.alias("patterns"))

        places = F.sequence(F.lit(0), F.size(rows) - 1)

        def with_heads(flags: Column) -> Column:
            heads = F.filter(places, lambda k: F.get(flags, k) == 1)
            return let(running_sums(flags), lambda nth: let(heads, lambda h: F.transform(rows, lambda x, k: token(x, k, nth, h))))

        return F.filter(let(F.transform(places, own), with_heads), lambda t: F.length(t["value"]) > 0).cast(_TOKEN)

    return F.coalesce(_matches(F.col(text), CANDIDATE, described), F.array().cast(_TOKEN))


def looks_secret(value: Column) -> Column:
    """Long runs of letters and digits that change often and use many characters: keys, hashes, access tokens."""
    shape = value.rlike(r"^[A-Za-z0-9_+/=-]{20,}$") & (F.regexp_count(value, F.lit("[0-9](?=[A-Za-z])|[A-Za-z](?=[0-9])")) >= 5)
    return F.when(shape, F.size(F.array_distinct(F.split(value, ""))) >= 10).otherwise(False)


def find_base(docs: DataFrame) -> DataFrame:
    """row, doc_id, the base spans of each kind, and candidates; one row per row of docs."""
    rows = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    rows = rows.select("doc_id", "text", F.when(F.col("text").rlike("[0-9@]"), F.col("text")).otherwise(F.lit("")).alias("some"))
    return rows.select(
        F.monotonically_increasing_id().alias("row"), "doc_id", *[base_spans(k, "some").alias(k) for k in KINDS], candidates("some").alias("tokens")
    )


def _tagged(n: int, kind: str) -> Column:
    """The base spans of a kind with its place in order and its name."""
    return F.transform(kind, lambda s: F.struct(F.lit(n + 1).alias("order"), s["start"].alias("start"), s["end"].alias("end"), F.lit(kind).alias("kind")))


def _all_tagged() -> Column:
    return F.concat(*[_tagged(n, k).cast(_TAGGED) for n, k in enumerate(KINDS)])


def token_instances(found: DataFrame) -> DataFrame:
    """row, start, end, value, pattern, seed (the base kind of the value, "secret" by its shape, or null): values outside base
    spans, and those that begin one."""
    spans = _all_tagged()
    rows = found.where(F.size("tokens") > 0).select("row", spans.alias("spans"), F.explode("tokens").alias("t"))
    begun = F.filter("spans", lambda s: s["start"] == F.col("t.start"))
    touched = F.exists("spans", lambda s: (s["start"] < F.col("t.end")) & (F.col("t.start") < s["end"]))
    rows = rows.select("row", "t.start", "t.end", "t.value", "t.patterns", F.when(F.size(begun) > 0, F.element_at(begun, 1)["kind"]).alias("kind"), touched.alias("touched"))
    rows = rows.where(F.col("kind").isNotNull() | ~F.col("touched"))
    seed = F.coalesce("kind", F.when(looks_secret(F.col("value")), "secret"))
    return rows.select("row", "start", "end", F.lower("value").alias("value"), F.explode("patterns").alias("pattern"), seed.alias("seed"))


def score_graph(instances: DataFrame, rounds: int = ROUNDS, min_seeds: int = MIN_SEEDS, min_confidence: float = MIN_CONFIDENCE) -> DataFrame:
    """value, kind, score of instances that no base pattern gives, by the confidence of the patterns they stand in. Instances
    that reach min_confidence are seeds of their kind from the next round on and can make further patterns eligible; the loop
    ends when as many rounds as given have added none."""
    edges = materialize(instances.groupBy("pattern", "value").agg(F.max("seed").alias("seed")), "edges")
    size = edges.groupBy("pattern").agg(F.count(F.lit(1)).alias("n"))
    based = edges.where(F.col("seed").isNotNull()).groupBy("pattern", F.col("seed").alias("kind")).agg(F.count(F.lit(1)).alias("seeds"))
    shaped = F.coalesce(F.col("seed") == "secret", F.lit(False))
    free = edges.where(F.col("seed").isNull() | shaped).select("pattern", "value", shaped.alias("shaped"))
    fits = F.lit(False)
    for kind in ALL_KINDS:
        fits = fits | ((F.col("kind") == kind) & F.col("value").rlike(FORMS[kind]))
    seeded = known = scores = None
    sure = quiet = 0
    while scores is None or quiet < rounds:
        if not quiet:
            # only patterns with enough seeds of a kind can become confident; they are derived anew when seeds were added
            lifted = based.withColumn("added", F.lit(0).cast("bigint"))
            if scores is not None:
                strong = scores.where((F.col("score") >= min_confidence) & ~F.col("shaped")).drop("shaped")
                added = free.join(strong, "value").groupBy("pattern", "kind").agg(F.count(F.lit(1)).alias("added"))
                lifted = lifted.unionByName(added.withColumn("seeds", F.lit(0).cast("bigint")))
                lifted = lifted.groupBy("pattern", "kind").agg(F.sum("seeds").alias("seeds"), F.sum("added").alias("added"))
            eligible = lifted.where(F.col("seeds") + F.col("added") >= min_seeds).select("pattern", "kind", "seeds")
            old = (seeded, known)
            seeded = materialize(eligible.join(size, "pattern"), "patterns")
            # a value with a secret's shape is no instance of another kind
            able = fits & (~F.col("shaped") | (F.col("kind") == "secret"))
            known = materialize(free.join(seeded.select("pattern", "kind"), "pattern").where(able).select("pattern", "value", "kind", "shaped"), "instances")
            for table in old:
                drop_scratch(table)
        if scores is None:
            gained = seeded.withColumn("found", F.lit(0.0))
        else:
            weighed = scores.where(~F.col("shaped")).withColumn("score", F.when(F.col("score") >= min_confidence, 1.0).otherwise(F.col("score"))).drop("shaped")
            sums = known.join(weighed, ["value", "kind"]).groupBy("pattern", "kind").agg(F.sum("score").alias("found"))
            gained = seeded.join(sums, ["pattern", "kind"], "left").withColumn("found", F.coalesce("found", F.lit(0.0)))
        confidence = gained.select("pattern", "kind", ((F.col("seeds") + F.col("found")) / (F.col("n") + 1.0)).alias("confidence"))
        # 1 - product of (1 - confidence) over the instance's patterns; rounded, as sums of doubles depend on their order
        missed = F.sum(F.log(F.greatest(F.lit(1e-9), 1 - F.col("confidence"))))
        after = known.join(confidence, ["pattern", "kind"]).groupBy("value", "kind", "shaped").agg(missed.alias("missed"))
        chance = F.exp("missed") * F.when(F.col("shaped"), 1 - SHAPE_PRIOR).otherwise(1.0)
        after = materialize(after.select("value", "kind", "shaped", F.round(1 - chance, 9).alias("score")), "scores")
        drop_scratch(scores)
        scores = after
        now = scores.where(F.col("score") >= min_confidence).count()
        quiet = 0 if now > sure else quiet + 1
        sure = max(sure, now)
    return scores.select("value", "kind", "score")


@owning
def find_pii(docs: DataFrame, min_confidence: float = MIN_CONFIDENCE) -> DataFrame:
    """One row per row of docs: doc_id, base spans by kind, and all spans (kind, start, end) with the discovered ones."""
    found = materialize(find_base(docs), "base")
    instances = materialize(token_instances(found), "tokens")
    good = score_graph(instances, min_confidence=min_confidence).where(F.col("score") >= min_confidence)
    best = good.groupBy("value").agg(F.max(F.struct("score", "kind"))["kind"].alias("kind"))
    new = instances.where(F.col("seed").isNull() | (F.col("seed") == "secret")).select("row", "start", "end", "value").distinct().join(best, "value")
    order = F.array_position(F.array(*[F.lit(k) for k in ALL_KINDS]), F.col("kind")).cast("int")
    new = new.groupBy("row").agg(F.collect_list(F.struct(order.alias("order"), "start", "end", "kind")).cast(_TAGGED).alias("new"))
    none = F.array().cast(_TAGGED)
    everything = F.array_sort(F.concat(_all_tagged(), F.coalesce("new", none)))
    return found.join(new, "row", "left").select("doc_id", *KINDS, everything.alias("spans"))


def _listed(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


@owning
def op5_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find_pii(read_table(spark, sf_dir, "documents"))
    of_kind = lambda kind: F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("bigint")
    return found.select(
        "doc_id", *[F.size(k).cast("bigint").alias(f"n_{k}") for k in KINDS], F.sha2(_listed(_all_tagged()).cast("binary"), 256).alias("base_sha256"),
        _listed(F.col("spans")).alias("spans"), of_kind("secret").alias("n_secret"), F.size("spans").cast("bigint").alias("n_spans"),
        (F.size("spans") - F.size(_all_tagged())).cast("bigint").alias("n_discovered"),
    )
