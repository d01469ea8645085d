"""Operator 1: personal data by plain patterns and bootstrapped contexts, in built-in functions only.

Base spans of four kinds come from regular expressions written so that the JVM matches them
without recursion or quadratic retries: separators whose role depends on their neighbours are
first replaced, one character for one, by private-use characters.  Positions are running sums
of the lengths of the pieces around the matches.

A bootstrap adds spans.  Its seed entities are the base spans, values that stand behind a key name
(``token = "..."``) and values of a few published key formats.  What surrounds and shapes an entity
is its lexical patterns: the key it is assigned to, the words beside it, its alphabet and length,
its first letters.  The graph of patterns and instances is scored in turns, by kind: a pattern by
the scores of its instances over all its instances, an instance by its patterns; instances accepted
in one turn bring in patterns in the next.  An occurrence is reported by its own patterns, with its
kind.  Plain numbers that no base rule takes (a failed check digit, a part above 255) count against
the patterns they stand in and are never reported.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dyadfactor.llm.common import stored

KINDS = ("email", "ip", "card", "phone")
JOINT, LOOSE_DOT, OTHER = "\ue000", "\ue002", "\ue003"
BLANK = r" \t-\r"

PATTERN = {
    # a dot inside a domain has a label character on both sides; every other dot is LOOSE_DOT
    "email": rf"(?:(?<![A-Za-z0-9._%+{LOOSE_DOT}-])|\G)[A-Za-z0-9._%+{LOOSE_DOT}-]++@[A-Za-z0-9-]++\.[A-Za-z0-9.-]++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    # single separators between digits are JOINT
    "card": rf"(?<![0-9{JOINT}])[0-9][0-9{JOINT}]++",
    "phone": r"\+[0-9][ ().0-9-]+[0-9]",
}
TOKEN = rf"(?<![^{BLANK}])[^{BLANK}0-9@]*+[0-9@][^{BLANK}]*+"
PART = "0*(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[1-9]?[0-9])"

#: Key names whose assigned values are seeds, and published formats of keys.
SEED_KEYS = r"(?:^|[^\p{L}])(?:password|passwd|pwd|secret|token|api[_-]?key|access[_-]?key)[\"'`]?\s*[=:]+\s*$"
SEED_FORMATS = r"^(?:AKIA|ASIA)[0-9A-Z]{16}$|^gh[pousr]_[0-9A-Za-z]{36}$|^sk_live_[0-9A-Za-z]{24,}$"
SECRET = len(KINDS) + 1
KIND_NAMES = (*KINDS, "secret")
#: A value shorter than this is no entity.
LEAST_LENGTH = 6
#: A pattern is trusted from so many distinct instances and this confidence; an occurrence is reported from this score.
LEAST_INSTANCES, LEAST_CONFIDENCE, LEAST_SCORE, ROUNDS = 3, 0.8, 0.9, 3
#: Text beside a token in which its neighbouring words are looked for; a word that fills it is no pattern.
CONTEXT_CHARS = 256
CHUNK = 256


def bound(value: Column, use) -> Column:
    """``use(value)`` with the value worked out once, however often (or inside whichever lambda) it is used."""
    return F.get(F.transform(F.array(value), use), F.lit(0))


def running_sums(array: Column) -> Column:
    """Inclusive running sums of an array of longs: chunk by chunk, so an array of any length stays cheap."""
    return bound(array, _running_sums)


def _running_sums(values: Column) -> Column:
    chunks = F.sequence(F.lit(0), F.greatest(F.ceil(F.size(values) / CHUNK).cast("int") - 1, F.lit(0)))
    part = lambda c: F.slice(values, c * CHUNK + 1, CHUNK)
    zero, none = F.lit(0).cast("long"), F.array().cast("array<bigint>")

    def sums(array, start, before):
        first = F.struct(start.alias("t"), none.alias("o"))
        step = lambda a, x: F.struct((a["t"] + x).alias("t"), F.concat(a["o"], F.array(a["t"] if before else a["t"] + x)).alias("o"))
        return F.aggregate(array, first, step, lambda a: a["o"])

    totals = F.transform(chunks, lambda c: F.aggregate(part(c), zero, lambda a, x: a + x))
    starts = sums(totals, zero, True)
    return F.flatten(F.zip_with(chunks, starts, lambda c, s: sums(part(c), s, False)))


def prepared(text: Column, kind: str) -> Column:
    """The text with one-for-one replacements that make the kind's pattern free of context."""
    if kind == "email":
        return F.regexp_replace(F.translate(text, LOOSE_DOT, OTHER), r"(?<![A-Za-z0-9-])\.|\.(?![A-Za-z0-9-])", LOOSE_DOT)
    if kind == "card":
        return F.regexp_replace(F.translate(text, JOINT, OTHER), "(?<=[0-9])[ -](?=[0-9])", JOINT)
    return text


def gate(text: Column, kind: str) -> Column:
    """A cheap test that every text with a match passes."""
    if kind == "email":
        return text.contains("@")
    if kind == "phone":
        return text.contains("+")
    if kind == "ip":
        return text.rlike(r"[0-9]\.[0-9]")
    return text.rlike("[0-9][0-9 -]{11}[0-9]")


def valid(match: Column, kind: str) -> Column:
    digits = F.regexp_replace(match, "[^0-9]", "")
    if kind == "ip":
        return match.rlike(rf"^{PART}\.{PART}\.{PART}\.{PART}$")
    if kind == "phone":
        return F.length(digits).between(9, 15)
    if kind == "card":
        back = F.reverse(digits)

        def share(i):
            d = F.substr(back, i, F.lit(1)).cast("int")
            return F.when(i % 2 == 1, d).when(d > 4, 2 * d - 9).otherwise(2 * d)

        luhn = F.aggregate(F.sequence(F.lit(1), F.length(digits)), F.lit(0), lambda a, i: a + share(i)) % 10 == 0
        return F.when(F.length(digits).between(13, 19), luhn).otherwise(F.lit(False))
    return F.lit(True)


def _check(kind: str, field: str | None = None):
    """The kind's check as a one-argument function of a match, or of a struct that holds it."""
    return lambda x: valid(x if field is None else x[field], kind)


def _cut(frame: DataFrame, pattern: str, text: str, when: Column) -> DataFrame:
    """Adds ``_m`` (matches) and ``_p`` (the pieces around them, one more); both null where ``when`` fails."""
    frame = frame.withColumn("_m", F.when(when, F.regexp_extract_all(text, F.lit(pattern), F.lit(0))))
    return frame.withColumn("_p", F.when(F.size("_m") > 0, F.split(text, pattern, -1)))


def _located(matches: str, pieces: str) -> Column:
    """Array of (m, s, e): each match with its start and end in code points."""
    lengths = F.zip_with(F.col(matches), F.slice(F.col(pieces), F.lit(1), F.size(matches)), lambda m, p: (F.length(m) + F.length(p)).cast("long"))
    return F.zip_with(F.col(matches), running_sums(lengths), lambda m, e: F.struct(m.alias("m"), (e - F.length(m)).alias("s"), e.alias("e")))


SPANS = "array<struct<s:bigint,e:bigint>>"


def with_base(frame: DataFrame, text: str) -> DataFrame:
    """Adds one array of (s, e) per kind."""
    for kind in KINDS:
        t = F.col(text)
        frame = frame.withColumn("_t", F.when(gate(t, kind), prepared(t, kind)))
        frame = _cut(frame, PATTERN[kind], "_t", F.col("_t").isNotNull())
        frame = frame.withColumn("_x", F.when(F.size("_m") > 0, _located("_m", "_p")))
        good = F.transform(F.filter("_x", _check(kind, "m")), lambda x: F.struct(x["s"], x["e"]))
        frame = frame.withColumn(kind, F.coalesce(good, F.array().cast(SPANS))).drop("_t", "_m", "_p", "_x")
    return frame


def _joined(kinds) -> Column:
    def lines(kind):
        name = (lambda x: F.concat(F.lit("context_"), x["kind"])) if kind == "context" else (lambda x: F.lit(kind))
        return F.transform(kind, lambda x: F.concat_ws(":", name(x), x["s"], x["e"]))

    return F.array_join(F.concat(*[lines(k) for k in kinds]), ",")


def _coded(number: int):
    return lambda b: F.struct(b["s"].alias("s"), b["e"].alias("e"), F.lit(number).alias("k"))


def occurrences(frame: DataFrame) -> DataFrame:
    """(id, th, s, e, value, kind, plain, patterns) of every token with a digit or at sign; ``frame`` has the base arrays.

    ``s`` and ``e`` bound the value: the token without a key name, quotes and closing marks.  ``kind``
    counts from 1 in ``KIND_NAMES``, 0 where the token is no seed.
    """
    x = _cut(frame.where(F.col("text").rlike("[0-9@]")), TOKEN, "text", F.lit(True))
    coded = [F.transform(k, _coded(n)) for n, k in enumerate(KINDS, 1)]
    x = x.withColumn("_x", _located("_m", "_p")).withColumn("_base", F.concat(*coded))
    part = lambda c: F.slice("_base", c * CHUNK + 1, CHUNK)
    last = F.greatest(F.ceil(F.size("_base") / CHUNK).cast("int") - 1, F.lit(0))
    bounds = F.transform(
        F.sequence(F.lit(0), last),
        lambda c: F.struct(part(c).alias("b"), F.array_min(F.transform(part(c), lambda b: b["s"])).alias("lo"), F.array_max(F.transform(part(c), lambda b: b["e"])).alias("hi")),
    )

    def touched(t, chunks):
        near = F.filter(chunks, lambda c: (c["lo"] < t["e"]) & (c["hi"] > t["s"]))
        return F.array_max(F.flatten(F.transform(near, lambda c: F.transform(F.filter(c["b"], lambda b: (b["s"] < t["e"]) & (b["e"] > t["s"])), lambda b: b["k"]))))

    def near(t, i, chunks):
        return F.struct(
            t["s"].alias("s"),
            t["m"].alias("token"),
            F.coalesce(touched(t, chunks), F.lit(0)).alias("kind"),
            F.right(F.get("_p", i), F.lit(CONTEXT_CHARS)).alias("before"),
            F.left(F.get("_p", i + 1), F.lit(CONTEXT_CHARS)).alias("after"),
        )

    # Everything a row needs is inside its struct, so no array is copied per token.  The outer
    # form keeps the optimiser from adding a filter that would work the whole array out again.
    x = x.withColumn("_o", bound(bounds, lambda chunks: F.transform("_x", lambda t, i: near(t, i, chunks)))).select("id", "th", F.explode_outer("_o").alias("o")).select("id", "th", "o.*").where("s is not null")
    x = x.withColumn("_t", F.regexp_replace("token", r"(?<=[\p{L}\p{N}])[^\p{L}\p{N}]++$", ""))
    x = x.withColumn("value", F.regexp_replace("_t", "^.*[=:\"'`]", ""))
    begin = F.length("_t") - F.length("value")
    x = x.withColumn("_lead", F.lower(F.concat("before", F.substring("_t", F.lit(1), begin))))
    x = x.withColumn("_lead", F.regexp_replace("_lead", r"[\"'`(\[{<]+$", ""))
    x = x.withColumn("e", F.col("s") + F.length("_t")).withColumn("s", F.col("s") + begin)
    x = x.where((F.length("value") >= LEAST_LENGTH) & F.col("value").rlike("[0-9@]"))
    plain = F.col("value").rlike(r"^[0-9.,:/()+-]+$")
    seed = (F.col("_lead").rlike(SEED_KEYS) | F.col("value").rlike(SEED_FORMATS)) & ~plain
    x = x.withColumn("plain", plain).withColumn("kind", F.when(F.col("kind") > 0, F.col("kind")).when(seed, SECRET).otherwise(0))

    def some(pattern, text, group=1):
        found = F.regexp_extract(text, pattern, group)
        return F.when((F.length(found) > 0) & (F.length(found) < CONTEXT_CHARS), found)

    key = some(r"([\p{L}_-]+)[\"'`]?\s*[=:]+\s*$", F.col("_lead"))
    left = some(rf"([^{BLANK}]++)[{BLANK}]*$", F.col("_lead"))
    right = some(rf"^[{BLANK}]*([^{BLANK}]+)", F.lower("after"))
    v = F.col("value")
    letters = v.rlike("[A-Za-z]")
    alphabet = F.when(v.rlike("^[0-9a-f]+$") & letters, "hex").when(v.rlike("^[0-9A-Z]+$") & letters, "upper").when(v.rlike("^[0-9A-Za-z]+$") & letters, "letters")
    shape = F.when(F.length(v) >= 8, F.concat_ws(" ", alphabet, F.length(v)))
    shape = F.when(alphabet.isNotNull(), shape)
    first = F.when(v.rlike("^[A-Za-z]{4}"), F.concat_ws(" ", F.substring(v, 1, 4), shape))
    x = x.withColumns({"_k": key, "_l": left, "_r": right, "_s": shape, "_f": F.when(shape.isNotNull(), first)})
    named = [F.concat(F.lit(f"{n} "), F.col(c)) for n, c in (("K", "_k"), ("L", "_l"), ("R", "_r"), ("S", "_s"), ("F", "_f"))]
    both = F.concat(F.lit("B "), F.col("_l"), F.lit(" "), F.col("_r"))
    patterns = F.array_compact(F.array(*named, both))
    return x.select("id", "th", "s", "e", "value", "kind", "plain", patterns.alias("patterns"))


def _noisy_or(confidence: str) -> Column:
    return 1 - F.exp(F.sum(F.log1p(-F.least(confidence, F.lit(0.9999)))))


def learn(found: DataFrame) -> DataFrame:
    """(pattern, as_kind, conf): trusted patterns of the scored pattern-instance graph, by kind."""
    edges = stored(found.select("value", "kind", F.explode("patterns").alias("pattern")).groupBy("pattern", "value").agg(F.max("kind").alias("kind")))
    size = edges.groupBy("pattern").agg(F.count("*").alias("size"))
    known = edges.where("kind > 0").select("pattern", F.col("kind").alias("as_kind"), F.lit(1.0).alias("score"))
    instances, trusted = None, None
    for _ in range(ROUNDS):
        scored = known
        if instances is not None:
            more = edges.where("kind = 0").join(instances, "value").select("pattern", "as_kind", "score")
            scored = known.unionByName(more)
        sums = scored.groupBy("pattern", "as_kind").agg(F.sum("score").alias("total"), F.count_if(F.col("score") >= LEAST_SCORE).alias("sure"))
        conf = F.col("total") / (F.col("size") + 1)  # one doubt, so a pattern of few instances stays unsure
        trusted = sums.where(F.col("sure") >= LEAST_INSTANCES).join(size, "pattern").withColumn("conf", conf).where(F.col("conf") >= LEAST_CONFIDENCE)
        trusted = stored(trusted.select("pattern", "as_kind", "conf"))
        instances = stored(edges.where("kind = 0").join(trusted, "pattern").groupBy("value", "as_kind").agg(_noisy_or("conf").alias("score")))
    return trusted


def accepted(found: DataFrame, trusted: DataFrame) -> DataFrame:
    """(id, th, s, e, as_kind) of seeds behind key names and of occurrences whose own patterns are sure enough."""
    seeds = found.where(F.col("kind") == SECRET).select("id", "th", "s", "e", F.col("kind").alias("as_kind"))
    free = found.where("kind = 0 and not plain").select("id", "th", "s", "e", F.explode("patterns").alias("pattern"))
    score = free.join(trusted, "pattern").groupBy("id", "th", "s", "e", "as_kind").agg(_noisy_or("conf").alias("score"))
    best = score.where(F.col("score") >= LEAST_SCORE).groupBy("id", "th", "s", "e").agg(F.max_by("as_kind", F.struct("score", "as_kind")).alias("as_kind"))
    return seeds.distinct().unionByName(best)


def find(docs: DataFrame, id_col="doc_id", text_col="text", keep_text=False) -> DataFrame:
    """One row per row: (id, th, email, ip, card, phone, secret, context[, text]).

    Each is an array of (s, e) in code points; ``context`` has the kind too and holds discovered
    spans of the four base kinds.  Null text counts as empty.  Rows that repeat an id with another
    text are told apart by the text's hash; repeated rows get the same spans each.  Extra columns
    are ignored; an empty input gives no rows.
    """
    x = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    x = x.withColumn("th", F.xxhash64("text"))
    base = with_base(x, "text")
    found = stored(occurrences(base))
    spans = accepted(found, learn(found))
    name = F.get(F.array(*[F.lit(k) for k in KIND_NAMES]), F.col("as_kind") - 1)
    new = (
        spans.groupBy("id", "th")
        .agg(
            F.array_sort(F.collect_set(F.when(F.col("as_kind") == SECRET, F.struct("s", "e")))).alias("secret"),
            F.array_sort(F.collect_set(F.when(F.col("as_kind") < SECRET, F.struct("s", "e", name.alias("kind"))))).alias("context"),
        )
        .select(F.col("id").alias("_id"), F.col("th").alias("_th"), "secret", "context")
    )
    both = base.join(new, base["id"].eqNullSafe(new["_id"]) & (base["th"] == new["_th"]), "left")
    empty = lambda c, kind: F.coalesce(c, F.array().cast(kind)).alias(c)
    return both.select("id", "th", *KINDS, empty("secret", SPANS), empty("context", "array<struct<s:bigint,e:bigint,kind:string>>"), *(["text"] if keep_text else []))


def redact(docs: DataFrame, id_col="doc_id", text_col="text") -> DataFrame:
    """``docs`` with every found span replaced by its kind in brackets; null texts stay null, other columns are kept."""
    whole = docs.withColumn("_text", F.coalesce(F.col(text_col), F.lit(""))).withColumn("_th", F.xxhash64("_text"))
    tagged = [F.expr(f"transform({k}, x -> struct(x.s as s, x.e as e, '[{k.upper()}]' as tag))") for k in KIND_NAMES]
    tagged.append(F.expr("transform(context, x -> struct(x.s as s, x.e as e, concat('[', upper(x.kind), ']') as tag))"))
    spans = find(docs, id_col, text_col).select(F.col("id").alias("_i"), F.col("th").alias("_h"), F.array_sort(F.concat(*tagged)).alias("_cut"))
    # texts without a span stay as they are and need no partner
    spans = stored(spans.where(F.size("_cut") > 0).dropDuplicates(["_i", "_h"]))
    x = whole.join(spans, whole[id_col].eqNullSafe(spans["_i"]) & (whole["_th"] == spans["_h"]), "left").drop("_i", "_h", "_th")

    def put(state, cut):
        out = F.concat(state["out"], F.substring("_text", state["at"] + 1, cut["s"] - state["at"]), cut["tag"])
        return F.when(cut["s"] >= state["at"], F.struct(cut["e"].cast("int").alias("at"), out.alias("out"))).otherwise(F.struct(F.greatest(state["at"], cut["e"].cast("int")).alias("at"), state["out"].alias("out")))

    start = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))
    text = F.aggregate("_cut", start, put, lambda state: F.concat(state["out"], F.substring("_text", state["at"] + 1, F.length("_text"))))
    text = F.when(F.size("_cut") > 0, text).otherwise(F.col("_text"))
    return x.withColumn(text_col, F.when(F.col(text_col).isNotNull(), text)).drop("_text", "_cut")
