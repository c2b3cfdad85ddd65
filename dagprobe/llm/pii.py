"""Personal data by bootstrapped contextual extraction, in DataFrame operations only.

Base patterns (and, for secrets, key formats) give seed entities. The words around them, the label glued to them and,
for secrets, their spelling become lexical patterns; patterns and the instances seen in them form a bipartite graph,
scored by turns: a pattern is as reliable as its instances are known to be of its kind, an unknown instance as likely
as its patterns are reliable. Instances found so count as known in the next turn and bring up new patterns, until a
turn changes nothing. Reliable patterns claim the identifier-like slots, of one or more tokens, that no seed covers.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dagprobe.llm.common import BLANK_RUN, materialise, row_key, small_or_none, text_of

KINDS = ("email", "ip", "card", "phone")
#: The kind that the method adds to the base ones, with seeds of its own.
ALL_KINDS = (*KINDS, "secret")
SECRET = len(KINDS)
#: The base patterns. Runs are possessive and a match starts where its run starts (or where the last match ended), which
#: changes no match and keeps long runs linear and off the stack.
MATCHERS = (
    r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    r"(?:(?<![0-9])|\G)[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    r"[0-9](?:[\x20-]?[0-9])++",
    r"\+[0-9][\x20().0-9-]+[0-9]",
    # Seeds of secrets: the value of an assignment to a key-like name, and access key ids.
    r"(?:(?<=(?i:key|secret|token|password|passwd|pwd)[\"']{0,1}\x20{0,1}[=:]\x20{0,1}[\"']{0,1})[A-Za-z0-9+/_.~-]{16,}+|(?<![A-Za-z0-9])AKIA[0-9A-Z]{16}(?![A-Za-z0-9]))",
)
#: What a text must hold for a kind to be looked for at all; a pattern for secrets.
HINTS = ("@", ".", None, "+", r"(?i:key|secret|token|password|passwd|pwd)[\"']?\x20?[=:]|AKIA")
_UNIT = r"[^\x20\x09-\x0D\"'=:;,<>(){}\[\]|]"
_PLAIN = r"[^\x20\x09-\x0D0-9@\"'=:;,<>(){}\[\]|]"
#: An identifier-like slot: an address in words, groups of digits that blanks, brackets or signs hold together, or a run
#: without blanks, quotes and separators that has a digit or an at sign, with further groups of digits after it.
TOKEN = (
    rf"(?<!{_UNIT})(?:[A-Za-z0-9._%+-]{{2,64}}+\x20[(\[]?at[)\]]?\x20[A-Za-z0-9-]{{1,64}}+(?:\x20[(\[]?dot[)\]]?\x20[A-Za-z0-9-]{{1,24}}+){{1,3}}+"
    rf"|\([0-9]{{1,5}}\)(?:[\x20./-]?[0-9]{{2,6}}){{1,6}}+"
    rf"|{_PLAIN}*+[0-9@]{_UNIT}*+(?:\x20\(?[0-9]{{2,6}}\)?(?!{_UNIT})){{0,6}}+)"
)
IP_PARTS = r"\A0*+(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[1-9]?[0-9])?(?:\.0*+(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[1-9]?[0-9])?){3}\z"
MENTION = "array<struct<k:int,s:bigint,e:bigint,instance:bigint,left:bigint,around:bigint,label:bigint,spelling:bigint>>"

#: A pattern needs so many distinct seed instances of its kind, and this confidence; an instance this score.
LEAST_SEEDS, LEAST_CONFIDENCE, LEAST_SCORE = 5, 0.8, 0.8
#: Turns of the bootstrap, if it has not come to rest before.
ROUNDS = 12
#: What an instance of unknown kind weighs against a pattern, as long as nothing speaks for it.
UNKNOWN_WEIGHT = 0.5
#: Discovered spans of so many documents are sent to all executors; beyond that they are joined by shuffle.
BROADCAST_DOCS = 100_000


def luhn(digits: Column) -> Column:
    padded = F.lpad(digits, 20, "0")  # zeros in front change no sum, and the doubled places become the odd ones
    digit = lambda i: F.substring(padded, i, F.lit(1)).cast("int")
    value = lambda i: F.when(i % 2 == 0, digit(i)).otherwise(2 * digit(i) - F.when(digit(i) > 4, 9).otherwise(0))
    return F.aggregate(F.sequence(F.lit(1), F.lit(20)), F.lit(0), lambda acc, i: acc + value(i)) % 10 == 0


def holds(kind: int, match: Column) -> Column:
    """Whether a match of the base pattern is an entity."""
    if kind == 1:
        return F.rlike(match, F.lit(IP_PARTS))
    if kind == 2:
        digits = F.translate(match, " -", "")
        return F.length(digits).between(16, 19) & luhn(digits)
    if kind == 3:
        return F.length(F.translate(match, " ().+-", "")).between(8, 15)
    if kind == SECRET:
        return F.rlike(match, F.lit("[0-9]")) & F.rlike(match, F.lit("[A-Za-z]"))
    return F.lit(True)


def found(text: Column, matcher: str) -> Column:
    """Matches in order, each with the gaps before and after it: from them follow positions in code points and contexts."""
    matches, gaps = F.regexp_extract_all(text, F.lit(matcher), F.lit(0)), F.split(text, matcher)
    return F.arrays_zip(matches.alias("m"), F.slice(gaps, 1, F.size(matches)).alias("g"), F.slice(gaps, 2, F.size(matches)).alias("n"))


def context_words(gap: Column, last: bool) -> Column:
    part = F.right(gap, F.lit(48)) if last else F.left(gap, F.lit(48))
    return F.filter(F.split(F.regexp_replace(F.lower(part), "[0-9]+", "0"), BLANK_RUN), lambda w: w != "")


def label_of(gap: Column) -> Column:
    """The name that ends right before a slot with a sign of assignment: name=, name: ", name ( and the like; empty if there is none."""
    return F.lower(F.regexp_extract(F.right(gap, F.lit(48)), r"([\p{L}\p{N}_.-]{1,40}+[\"']?\x20?[=:#(\[<]\x20?[\"']?)\z", 1))


def spelling_of(core: Column) -> Column:
    """The class of letters of a long slot of letters and digits, as secrets are spelled; empty for others."""
    n = F.length(core)
    mixed = n.between(16, 512) & F.rlike(core, F.lit("[0-9].*[0-9].*[0-9].*[0-9]")) & F.rlike(core, F.lit("[A-Za-z].*[A-Za-z].*[A-Za-z].*[A-Za-z]"))
    kind = F.when(F.rlike(core, F.lit(r"\A[0-9a-f]+\z")), "hex").when(F.rlike(core, F.lit(r"\A[0-9A-F]+\z")), "HEX").when(F.rlike(core, F.lit(r"\A[0-9A-Z]+\z")), "AN").when(F.rlike(core, F.lit(r"\A[0-9A-Za-z+/_-]+\z")), "An")
    return F.when(mixed, F.coalesce(kind, F.lit(""))).otherwise("")


def mentions(text: Column, kind: int) -> Column:
    """Spans of one kind (or of identifier-like slots: kind -1) with hashes of the instance and of its patterns."""
    items = found(text, MATCHERS[kind] if kind >= 0 else TOKEN)
    start = F.struct(F.lit(0).cast("long").alias("at"), F.array().cast(MENTION).alias("out"))

    def step(state: Column, x: Column) -> Column:
        m, g, n = x["m"], x["g"], x["n"]
        core = F.regexp_replace(m, r"[.,;:!?)\]}\"'*#$%&]++\z", "") if kind < 0 else m
        s = state["at"] + F.length(g)
        before, after = context_words(g, True), context_words(n, False)
        last = F.get(before, F.size(before) - 1)
        label = label_of(g)
        spelling = spelling_of(core) if kind in (-1, SECRET) else F.lit("")
        mention = F.struct(
            F.lit(kind).alias("k"),
            s.alias("s"),
            (s + F.length(core)).alias("e"),
            F.xxhash64(F.lower(core)).alias("instance"),
            F.when(last.isNotNull(), F.xxhash64(F.lit("left"), F.coalesce(F.get(before, F.size(before) - 2), F.lit("")), last)).alias("left"),
            F.when(last.isNotNull() & (F.size(after) > 0), F.xxhash64(F.lit("around"), last, F.get(after, 0))).alias("around"),
            F.when(label != "", F.xxhash64(F.lit("label"), label)).alias("label"),
            F.when(spelling != "", F.xxhash64(F.lit("spelling"), spelling)).alias("spelling"),
        )
        digits = F.length(core) - F.length(F.translate(core, "0123456789", ""))
        like = (digits >= 3) | F.rlike(core, F.lit(r"@|\x20[(\[]?dot[)\]]?\x20")) | ((label != "") & (digits >= 1))
        valid = holds(kind, m) if kind >= 0 else (F.length(core) >= 6) & like
        return F.struct((s + F.length(m)).alias("at"), F.when(valid, F.concat(state["out"], F.array(mention))).otherwise(state["out"]).cast(MENTION).alias("out"))

    return F.aggregate(items, start, step, lambda state: state["out"])


def masked(text: Column, kind: int, sign: str = "\u2588") -> Column:
    """The text with the entities of a kind overwritten, each code point by the sign, so that positions stay."""
    gaps = F.split(text, MATCHERS[kind])
    over = lambda m: F.when(holds(kind, m), F.repeat(F.lit(sign), F.length(m))).otherwise(m)
    covered = F.transform(F.regexp_extract_all(text, F.lit(MATCHERS[kind]), F.lit(0)), over)
    return F.concat(F.array_join(F.zip_with(F.slice(gaps, 1, F.size(covered)), covered, lambda g, m: F.concat(g, m)), ""), F.get(gaps, F.size(gaps) - 1))


def scanned(docs: DataFrame) -> DataFrame:
    """doc_id, row (its key), base, more and tokens: the mentions of the base kinds in order of kind and start, of seeds of
    secrets, and of other identifier-like slots."""
    none = F.array().cast(MENTION)
    df = docs.select(F.col("doc_id").cast("long").alias("doc_id"), row_key().alias("row"), text_of().alias("p_text"))
    df = df.withColumn("p_digit", F.rlike("p_text", F.lit("[0-9]")))
    rest = F.col("p_text")
    for kind, name in enumerate(KINDS):
        hint = F.col("p_digit") if HINTS[kind] == "." else F.lit(True)
        look = hint & (F.contains("p_text", F.lit(HINTS[kind])) if HINTS[kind] else F.col("p_digit"))
        df = df.withColumn(f"p_{name}", F.when(look, mentions(F.col("p_text"), kind)).otherwise(none))
    for kind in (3, 2, 1, 0):
        df = df.withColumn("p_rest", F.when(F.size(f"p_{KINDS[kind]}") > 0, masked(rest, kind)).otherwise(rest))
        rest = F.col("p_rest")
    # Secrets are looked for in what the base kinds leave.
    df = df.withColumn("p_more", F.when(F.col("p_digit") & F.rlike(rest, F.lit(HINTS[SECRET])), mentions(rest, SECRET)).otherwise(none))
    df = df.withColumn("p_rest", F.when(F.size("p_more") > 0, masked(rest, SECRET)).otherwise(rest))
    tokens = F.when(F.col("p_digit") | F.contains(rest, F.lit("@")) | F.rlike(rest, F.lit(r"\x20[(\[]?dot[)\]]?\x20")), mentions(rest, -1)).otherwise(none)
    return df.select("doc_id", "row", F.concat(*[f"p_{k}" for k in KINDS]).alias("base"), F.col("p_more").alias("more"), tokens.alias("tokens"))


def edges_of(spans: DataFrame) -> DataFrame:
    """row, k, s, e, instance, pattern: one row for each mention and pattern."""
    each = spans.select("row", F.inline(F.concat("base", "more", "tokens")))
    return each.select("row", "k", "s", "e", "instance", F.explode(F.array("left", "around", "label", "spelling")).alias("pattern")).where("pattern is not null")


def trusted_patterns(graph: DataFrame, known: DataFrame | None, least_seeds: int, least_score: float) -> DataFrame:
    """graph (pattern, instance, k), known (instance, kind, score) -> pattern, kind, confidence of the patterns with enough known
    instances of one kind: what speaks for that kind over all that the pattern was seen with."""
    seen = graph if known is None else graph.join(known.select("instance", F.col("kind").alias("s_kind"), "score"), "instance", "left")
    likely = F.lit(0.0) if known is None else F.coalesce("score", F.lit(0.0))
    kind = F.when(F.col("k") >= 0, F.col("k")) if known is None else F.when(F.col("k") >= 0, F.col("k")).otherwise(F.col("s_kind"))
    each = seen.select("pattern", kind.alias("kind"), F.when(F.col("k") >= 0, 1.0).otherwise(likely).alias("speaks"), F.when(F.col("k") >= 0, 1.0).otherwise(UNKNOWN_WEIGHT + (1 - UNKNOWN_WEIGHT) * likely).alias("weighs"))
    by_kind = each.groupBy("pattern", "kind").agg(F.count_if(F.col("speaks") >= least_score).alias("support"), F.sum("speaks").alias("speaks"), F.sum("weighs").alias("weighs"))
    of = F.when(F.col("kind").isNotNull(), F.struct("speaks", (-F.col("kind")).alias("order"), "support"))
    best = by_kind.groupBy("pattern").agg(F.max(of).alias("best"), F.sum("weighs").alias("all"))
    return best.where(F.col("best.support") >= least_seeds).select("pattern", (-F.col("best.order")).alias("kind"), (F.col("best.speaks") / F.col("all")).alias("confidence"))


def likely_instances(graph: DataFrame, trusted: DataFrame) -> DataFrame:
    """Unknown instances with the kind that their patterns speak for most, and its score."""
    near = small_or_none(trusted, BROADCAST_DOCS)
    by_kind = graph.where("k < 0").join(trusted if near is None else near, "pattern").groupBy("instance", "kind").agg((1 - F.exp(F.sum(F.log(1 - 0.99 * F.col("confidence"))))).alias("score"))
    return by_kind.groupBy("instance").agg(F.max(F.struct("score", (-F.col("kind")).alias("order"))).alias("top")).select("instance", (-F.col("top.order")).alias("kind"), F.col("top.score").alias("score"))


def discover(spans: DataFrame, least_seeds: int = LEAST_SEEDS, least_confidence: float = LEAST_CONFIDENCE, least_score: float = LEAST_SCORE, rounds: int = ROUNDS) -> DataFrame | None:
    """row, extra: the spans that reliable patterns claim; None where no pattern has enough known instances."""
    graph = materialise(edges_of(spans).groupBy("pattern", "instance").agg(F.max("k").alias("k")), "graph")
    known = trusted = before = None
    for _ in range(rounds):
        trusted = materialise(trusted_patterns(graph, known, least_seeds, least_score), "trusted")
        known = materialise(likely_instances(graph, trusted), "known")
        # At rest when neither the reliable patterns nor the likely instances are others than in the turn before.
        state = (trusted.where(F.col("confidence") >= least_confidence).agg(F.count("*"), F.bit_xor(F.xxhash64("pattern", "kind"))).first()[:], known.where(F.col("score") >= least_score).agg(F.count("*"), F.bit_xor(F.xxhash64("instance", "kind"))).first()[:])
        if state == before:
            break
        before = state
    if trusted is None or not before[0][0] or not before[1][0]:
        return None
    good = trusted.where(F.col("confidence") >= least_confidence).select("pattern", "kind")
    likely = known.where(F.col("score") >= least_score).select("instance", "kind")
    near = [small_or_none(x, BROADCAST_DOCS) for x in (good, likely)]
    good, likely = (x if n is None else n for x, n in zip((good, likely), near, strict=True))
    hits = edges_of(spans).where("k < 0").join(good, "pattern").join(likely, ["instance", "kind"])
    return materialise(hits.groupBy("row").agg(F.collect_set(F.struct(F.col("kind").alias("k"), "s", "e")).alias("extra")), "extra")


def personal_data(docs: DataFrame, least_seeds: int = LEAST_SEEDS, least_confidence: float = LEAST_CONFIDENCE, least_score: float = LEAST_SCORE) -> DataFrame:
    """docs(doc_id, text, ...) -> doc_id, base and spans: arrays of (k, s, e), kind, start and end in code points, end exclusive.

    One row for each input row. base are the entities of the base patterns, ordered by kind and start; spans also has
    the seeds of secrets and what the method found.
    A null text counts as empty; rows are told apart by id and text, null ids included, and repeated rows get equal results.
    Ties between kinds go to the one listed first. Empty tables give no rows; further columns are not read. Texts are
    searched whole.
    """
    spans = materialise(scanned(docs), "spans")
    extra = discover(spans, least_seeds, least_confidence, least_score)
    bare = lambda c: F.transform(c, lambda x: F.struct(x["k"].alias("k"), x["s"].alias("s"), x["e"].alias("e")))
    each = spans.select("doc_id", "row", bare("base").alias("base"), bare("more").alias("more"))
    if extra is None:
        return each.select("doc_id", "base", F.concat("base", "more").alias("spans"))
    near = small_or_none(extra, BROADCAST_DOCS)
    extra = (extra if near is None else near).withColumnRenamed("row", "x_row")
    both = each.join(extra, F.col("row") == F.col("x_row"), "left")
    return both.select("doc_id", "base", F.array_sort(F.concat("base", "more", F.coalesce("extra", F.array().cast("array<struct<k:int,s:bigint,e:bigint>>")))).alias("spans"))


def told(spans: Column) -> Column:
    """Spans as text: kind:start:end, joined by commas."""
    names = F.array(*[F.lit(k) for k in ALL_KINDS])
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", F.get(names, x["k"]), x["s"], x["e"])), ",")


def digest(result: DataFrame) -> DataFrame:
    """The counts of base spans by kind, their digest, all spans as text, and the number that the method adds."""
    count = lambda k: F.size(F.filter("base", lambda x: x["k"] == k)).cast("long")
    return result.select("doc_id", *[count(k).alias(f"n_{name}") for k, name in enumerate(KINDS)], F.sha2(told(F.col("base")), 256).alias("base_sha256"), told(F.col("spans")).alias("spans"), (F.size("spans") - F.size("base")).cast("long").alias("n_added"))


def redacted(docs: DataFrame) -> DataFrame:
    """The input with every span in its texts replaced by the name of its kind in angle brackets; overlapping spans become
    one. The columns of the input stay as they are, whatever their names."""
    spans = personal_data(docs.select(row_key().alias("doc_id"), "text")).where(F.size("spans") > 0).select(F.col("doc_id").alias("r_row"), "spans").groupBy("r_row").agg(F.first("spans").alias("r_spans"))
    spans = materialise(spans, "redact")
    near = small_or_none(spans, BROADCAST_DOCS)
    kind = "array<struct<s:bigint,e:bigint,k:int>>"

    def merge(acc: Column, x: Column) -> Column:
        last = F.get(acc, F.size(acc) - 1)
        longer = F.array(F.struct(last["s"].alias("s"), F.greatest(last["e"], x["e"]).alias("e"), last["k"].alias("k")))
        return F.when((F.size(acc) > 0) & (x["s"] < last["e"]), F.concat(F.slice(acc, 1, F.size(acc) - 1), longer)).otherwise(F.concat(acc, F.array(x))).cast(kind)

    names = F.array(*[F.lit(f"<{k.upper()}>") for k in ALL_KINDS])
    by_start = F.array_sort(F.transform("r_spans", lambda x: F.struct(x["s"].alias("s"), x["e"].alias("e"), x["k"].alias("k"))))
    # The user's columns travel in one struct, so that no name of theirs meets one of ours.
    rows = docs.select(row_key().alias("d_row"), text_of().alias("d_text"), F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("d"))
    joined = rows.join(spans if near is None else near, F.col("d_row") == F.col("r_row"), "left").withColumn("r_merged", F.aggregate(by_start, F.array().cast(kind), merge))
    end = lambda i: F.coalesce(F.get("r_merged", i)["e"], F.lit(0).cast("long"))
    piece = lambda x, i: F.concat(F.substring(F.col("d_text"), (end(i - 1) + 1).cast("int"), (x["s"] - end(i - 1)).cast("int")), F.get(names, x["k"]))
    tail = F.substring(F.col("d_text"), (end(F.size("r_merged") - 1) + 1).cast("int"), F.length("d_text"))
    text = F.when(F.col("r_merged").isNull(), F.col("d")["text"]).otherwise(F.concat(F.array_join(F.transform("r_merged", piece), ""), tail))
    return joined.select(*[text.alias(c) if c == "text" else F.col("d")[c].alias(c) for c in docs.columns])
