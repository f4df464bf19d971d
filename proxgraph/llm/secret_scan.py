"""Secret scans with DataFrame functions only.

Three fixed kinds are found by pattern. A fourth kind, ``markov``, takes every long run of key characters outside
the fixed spans, and compares two first-order character models: one of random strings, one of ordinary identifiers. Secrets
are the long stretches of a run's parts (between / _ - = +) whose log-likelihood ratio exceeds a threshold for each character;
without one, the run itself if its mean ratio exceeds it.

The models are fitted on labelled strings from a bounded sample of the documents (``sample`` rows, picked by a digest).
Random ones are what the fixed patterns catch there, and digests in two alphabets. Ordinary ones are the sample's own words: short
ones, long ones that stand in two documents or more, compounds of words that follow each other, and compounds of a list
of programmers' words. Three quarters of the strings are counted; the threshold is the one that serves the rest best.

Spark has no function that gives the places of all matches, so matches are bracketed by two control characters and the
places are read off the lengths of the parts. Those two characters are first swapped for another control character in
the text, which no pattern can match and which has the same length. Folds over matches go in blocks, so that arrays which grow
are short.

Edge cases: null is the empty text; texts without matches give empty strings and zero counts; the scan of one text is
linear in its length but for the matches' block sums, the redaction takes its length once for each mask; repeated rows give
equal rows; null ids pass through; an empty table gives no rows; other columns, whatever their names, are kept by ``redact``
and not read by ``scan``.
"""

from __future__ import annotations

import math
from collections import Counter
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from proxgraph.llm.shared import pin

OPEN, CLOSE, OTHER = "\x01", "\x02", "\x03"
#: Fixed patterns of the three base kinds, and the least length of what they must hold.
ASSIGN = r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ASSIGN_WORDS = ("password", "passwd", "secret", "token", "apikey", "api_key")
ASSIGN_LEAST = 6
ACCESS = r"AKIA[A-Z0-9]+"
ACCESS_LEAST = 20
HEX = r"[0-9a-f]+"
HEX_LEAST = 24
#: Candidates of the trained kind.
RUN = r"[A-Za-z0-9+/_=-]{20,}"
ALPHABET = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789+/_=-"
RUN_LEAST = 20
#: Documents that a fit reads, about, and how much dearer a wrong find is than a miss when the threshold is picked.
SAMPLE = 2000
WRONG = 20
#: Share of the classes' part in the smoothing, and its least strength in counts: an unseen pair of letters stays likely.
BACK_OFF, BACK_OFF_LEAST = 0.25, 20.0
#: Matches of one block of a fold.
FOLD = 256
#: A stretch ends where its sum has fallen this far below its best.
DROP = 4.0

#: Programmers' words for ordinary identifiers, besides the words of the documents.
PARTS = (
    "get set is has make build find load save open close read write parse format render update delete insert create "
    "user name file path index count total value list item node edge graph query result error message event handler "
    "request response server client config option default session account profile address order customer product "
    "image vector matrix buffer stream reader writer manager factory service provider controller component module"
).split()


def _folded(items: Column, first: Column, weigh, join, found: str, step) -> Column:
    """Concatenated results of a fold over ``items`` by blocks: ``weigh`` gives what an item adds to the state ``at``, ``join`` adds it, and
    ``step`` turns (state, item) into the next state (at, found)."""
    n = F.size(items)
    blocks = F.transform(F.sequence(F.lit(0), F.greatest(F.lit(0), F.ceil(n / FOLD).cast("int") - 1)), lambda b: F.slice(items, b * FOLD + 1, FOLD))
    blocks = F.when(n > 0, blocks).otherwise(F.array(items))
    added = F.transform(blocks, lambda block: F.aggregate(block, F.lit(0), lambda s, x: join(s, weigh(x))))
    start = F.struct(first.cast("int").alias("at"), F.array().cast("array<int>").alias("out"))
    starts = F.aggregate(added, start, lambda s, x: F.struct(join(s["at"], x).alias("at"), F.concat(s["out"], F.array(s["at"])).alias("out")), lambda s: s["out"])
    empty = F.array().cast(found)
    return F.flatten(F.zip_with(blocks, starts, lambda block, at: F.aggregate(block, F.struct(at.alias("at"), empty.alias("found")), step, lambda s: s["found"])))


def _plus(a: Column, b: Column) -> Column:
    return a + b


def _with_spans(text: Column, pattern: str, least: str) -> Column:
    """Array of (start, end, inner length) of all matches: ``least`` names the counted group, 0 or 1."""
    marked = F.regexp_replace(text, pattern, f"{OPEN}$0{CLOSE}" if least == "0" else f"{OPEN}$0{CLOSE}$1{CLOSE}")
    pieces = F.split(marked, OPEN)

    def measured(piece: Column) -> Column:
        parts = F.split(piece, CLOSE)
        matched = F.length(parts[0])
        return F.struct(matched.alias("m"), (F.length(parts[1]) if least == "1" else matched).alias("n"), F.length(parts[2] if least == "1" else parts[1]).alias("r"))

    def step(state: Column, x: Column) -> Column:
        span = F.struct(state["at"].alias("s"), (state["at"] + x["m"]).alias("e"), x["n"].alias("n"))
        return F.struct((state["at"] + x["m"] + x["r"]).alias("at"), F.concat(state["found"], F.array(span)).alias("found"))

    items = F.transform(F.slice(pieces, 2, F.greatest(F.size(pieces) - 1, F.lit(0))), measured)
    return _folded(items, F.length(pieces[0]), lambda x: x["m"] + x["r"], _plus, "array<struct<s:int,e:int,n:int>>", step)


def _at_least(spans: Column, least: int) -> Column:
    return F.filter(spans, lambda m: m["n"] >= least)


@dataclass(frozen=True)
class Model:
    """Log ratio of each character pair, the threshold, and what it does to held-out strings: the share of random ones found, the
    share of ordinary ones taken for random, and the precision at equal shares."""

    ratios: dict[tuple[str, str], float]
    threshold: float = 0.35
    recall: float = 0.0
    false_rate: float = 0.0

    @property
    def precision(self) -> float:
        return self.recall / max(self.recall + self.false_rate, 1e-300)


def labelled_strings(docs: DataFrame, text_col: str, sample: int) -> DataFrame:
    """(t, kind): different strings, random ones of kind 1 and ordinary ones of kind 0."""
    spark, space = docs.sparkSession, 1 << 30
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    share = min(1.0, sample / max(1, docs.count()))
    picked = docs.select(text.alias("t"))
    picked = picked if share == 1.0 else picked.where(F.pmod(F.xxhash64("t"), F.lit(space)) < int(share * space))
    caught = F.concat(F.regexp_extract_all("t", F.lit(ASSIGN), F.lit(1)), F.regexp_extract_all("t", F.lit("(" + ACCESS + ")"), F.lit(1)), F.regexp_extract_all("t", F.lit("([0-9a-f]{%d,})" % HEX_LEAST), F.lit(1)))
    plain = reduce(lambda t, p: F.regexp_replace(t, p, " "), (ASSIGN, ACCESS, "[0-9a-f]{%d,}" % HEX_LEAST), F.col("t"))
    words = F.filter(F.split(plain, "[^A-Za-z0-9+/_=-]+"), lambda w: w != "")
    read = picked.select(F.array_distinct(caught).alias("caught"), words.alias("words"))
    found = read.select(F.explode("caught").alias("t"), F.lit(1).alias("kind")).where(F.length("t") >= RUN_LEAST)
    seen = read.select(F.explode(F.array_distinct("words")).alias("t")).groupBy("t").agg(F.count(F.lit(1)).alias("docs"))
    common = seen.where((F.length("t") < RUN_LEAST) | (F.col("docs") > 1)).select("t", F.lit(0).alias("kind"))
    letters = read.select(F.filter("words", lambda w: w.rlike("^[A-Za-z]{1,15}$")).alias("w")).where(F.size("w") > 3)

    def compound(i: Column) -> Column:
        between = F.element_at(F.array(*map(F.lit, ("_", "-", "/", ""))), (F.pmod(F.floor(i / 4), F.lit(4)) + 1).cast("int"))
        return F.concat(F.element_at("w", i), between, F.initcap(F.element_at("w", i + 1)), between, F.element_at("w", i + 2), between, F.element_at("w", i + 3))

    joined = F.transform(F.sequence(F.lit(1), F.size("w") - 3, F.lit(4)), compound)
    joined = letters.select(F.explode(joined).alias("t"), F.lit(0).alias("kind"))

    n = spark.range(0, 4000)
    hexes = n.where("id < 2000").select(F.md5(F.col("id").cast("string")).alias("t"))
    base64 = n.select(F.regexp_replace(F.base64(F.unhex(F.sha2(F.col("id").cast("string"), 256))), "=", "").alias("t"))
    random = hexes.unionByName(base64.unionByName(base64.select(F.regexp_replace("t", "[+/]", "").alias("t")))).withColumn("kind", F.lit(1))
    parts = F.array(*[F.lit(p) for p in PARTS])

    def part(factor: int) -> Column:
        return F.element_at(parts, (F.pmod(F.xxhash64(F.col("id"), F.lit(factor)), F.lit(len(PARTS))) + 1).cast("int"))

    a, b, c = part(1), part(2), part(3)
    snake, camel = F.concat_ws("_", a, b, c), F.concat(a, F.initcap(b), F.initcap(c))
    ordinary = n.select(F.explode(F.array(snake, camel, F.concat_ws("-", a, b, c), F.upper(F.concat_ws("_", a, b)), F.concat(a, b, c), F.concat_ws("/", a, b, c), F.concat(F.initcap(a), F.initcap(b), F.pmod("id", F.lit(100)).cast("string")))).alias("t"), F.lit(0).alias("kind"))
    return reduce(DataFrame.unionByName, (found, common, joined, random, ordinary)).groupBy("t").agg(F.max("kind").alias("kind"))


def fit(docs: DataFrame, text_col: str = "text", sample: int = SAMPLE) -> Model:
    """The models and the threshold, from labelled strings; tables of at most as many rows as there are character pairs and buckets reach the driver."""
    strings = pin(labelled_strings(docs, text_col, sample))
    held = F.pmod(F.crc32("t"), F.lit(4)) == 3
    pairs = strings.where(~held & (F.length("t") > 1)).select("kind", F.explode(F.transform(F.sequence(F.lit(1), F.length("t") - 1), lambda i: F.substring("t", i, F.lit(2)))).alias("pair"))
    counts = ({}, {})
    for row in pairs.groupBy("pair", "kind").agg(F.count(F.lit(1)).alias("n")).collect():
        if all(c in ALPHABET for c in row.pair):
            counts[row.kind][row.pair] = row.n
    usual, random = map(_pair_model, counts)
    ratios = {pair: math.log(random[pair] / usual[pair]) for pair in usual}
    table = _literal(ratios)
    scored = strings.where(held & F.col("t").rlike("^" + RUN + "$")).select("kind", F.round(_run_ratio(F.col("t"), table), 2).alias("ratio"))
    ranked = sorted((r.ratio, r.kind, r["count"]) for r in scored.groupBy("ratio", "kind").count().collect())
    total = Counter()
    for _, kind, n in ranked:
        total[kind] += n
    best, below = Model(ratios), Counter()
    worth = -math.inf
    steps = sorted({r for r, _, _ in ranked})
    for at, up in zip(steps, [*steps[1:], None], strict=True):
        for ratio, kind, n in ranked:
            if ratio == at:
                below[kind] += n
        recall, wrong = (1 - below[kind] / max(1, total[kind]) for kind in (1, 0))
        if up is not None and total[0] and total[1] and recall - WRONG * wrong > worth:
            # Below 0 an ordinary string is the likelier one, whatever the held-out strings say.
            worth, best = recall - WRONG * wrong, Model(ratios, max(0.0, (at + up) / 2), recall, wrong)
    return best


def _class(c: str) -> str:
    return "a" if c.islower() else "A" if c.isupper() else "0" if c.isdigit() else "_"


def _pair_model(counts: dict[str, int]) -> dict[tuple[str, str], float]:
    """Probability of each character after each other one, smoothed by the counted steps between their classes."""
    sizes = Counter(map(_class, ALPHABET))
    steps, first = Counter(), Counter()
    for pair, n in counts.items():
        steps[_class(pair[0]), _class(pair[1])] += n
        first[pair[0]] += n
    out = {}
    for x in ALPHABET:
        k = _class(x)
        total = sum(steps[k, other] for other in sizes)
        weight = max(BACK_OFF_LEAST, BACK_OFF * first[x])
        for y in ALPHABET:
            by_class = (steps[k, _class(y)] + 1) / (total + len(sizes)) / sizes[_class(y)]
            out[x, y] = (counts.get(x + y, 0) + weight * by_class) / (first[x] + weight)
    return out


def _literal(ratios: dict[tuple[str, str], float]) -> Column:
    return F.array(*[F.lit(float(ratios[x, y])) for x in ALPHABET for y in ALPHABET])


def _run_sum(run: Column, table: Column) -> tuple[Column, Column]:
    """Sum of log ratios over the pairs of a run, and their number. Codes are places in the alphabet; the table is one literal array."""
    size = len(ALPHABET)
    codes = F.transform(F.split(run, ""), lambda c: F.instr(F.lit(ALPHABET), c) - 1)
    pairs = F.zip_with(F.slice(codes, 1, F.size(codes) - 1), F.slice(codes, 2, F.size(codes) - 1), lambda x, y: F.get(table, x * size + y))
    return F.aggregate(pairs, F.lit(0.0).cast("double"), lambda s, v: s + v), F.size(pairs)


def _run_ratio(run: Column, table: Column) -> Column:
    """Mean log ratio over the pairs of a run."""
    total, pairs = _run_sum(run, table)
    return total / F.greatest(pairs, F.lit(1))


def _stretches(run: Column, first: Column, table: Column, threshold: float) -> Column:
    """Spans of the long stretches of whole parts of a run whose sums over the threshold are greatest; one pass over the parts."""

    def scored(part: Column) -> Column:
        core = F.regexp_replace(part, "[/_=+-]$", "")
        total, pairs = _run_sum(core, table)
        return F.struct(F.length(part).alias("n"), F.length(core).alias("c"), (total - pairs * threshold).alias("g"))

    zero = F.lit(0.0).cast("double")
    span = "struct<s:int,e:int,n:int>"
    start = F.struct(first.cast("int").alias("at"), zero.alias("sum"), first.cast("int").alias("from"), zero.alias("best"), F.lit(0).alias("s"), F.lit(0).alias("e"), F.array().cast(f"array<{span}>").alias("found"))

    def with_best(state: Column) -> Column:
        long = (state["best"] > 0) & (state["e"] - state["s"] >= RUN_LEAST)
        here = F.struct(state["s"].alias("s"), state["e"].alias("e"), (state["e"] - state["s"]).alias("n"))
        return F.when(long, F.concat(state["found"], F.array(here))).otherwise(state["found"])

    def step(state: Column, part: Column) -> Column:
        fresh = state["sum"] <= 0
        total = F.when(fresh, part["g"]).otherwise(state["sum"] + part["g"])
        begin = F.when(fresh, state["at"]).otherwise(state["from"])
        better = total > state["best"]
        over = ~better & ((total <= 0) | (total < state["best"] - DROP))
        return F.struct(
            (state["at"] + part["n"]).alias("at"),
            F.when(over, zero).otherwise(total).alias("sum"),
            begin.alias("from"),
            F.when(over, zero).when(better, total).otherwise(state["best"]).alias("best"),
            F.when(better, begin).otherwise(state["s"]).alias("s"),
            F.when(better, state["at"] + part["c"]).otherwise(state["e"]).alias("e"),
            F.when(over, with_best(state)).otherwise(state["found"]).alias("found"),
        )

    return F.aggregate(F.transform(F.split(run, "(?<=[/_=+-])"), scored), start, step, with_best)


def _without(text: Column, pattern: str, group: str, least: int) -> Column:
    """The text with every character of the matches swapped for one that no pattern matches; matches too short stay."""
    marked = F.regexp_replace(text, pattern, f"{OPEN}$0{CLOSE}" if group == "0" else f"{OPEN}$0{CLOSE}$1{CLOSE}")

    def masked(piece: Column) -> Column:
        parts = F.split(piece, CLOSE)
        inner, rest = (parts[0], parts[1]) if group == "0" else (parts[1], parts[2])
        return F.when(F.size(parts) == 1, piece).otherwise(F.concat(F.when(F.length(inner) >= least, F.repeat(F.lit(OTHER), F.length(parts[0]))).otherwise(parts[0]), rest))

    return F.array_join(F.transform(F.split(marked, OPEN), masked), "")


def span_columns(docs: DataFrame, model: Model, text_col: str = "text") -> DataFrame:
    """Adds ``__spans``: array of (s, e, kind number, kind) ordered by start, then kind; base kinds are 0, 1, 2, the trained kind 3."""
    text = F.translate(F.coalesce(F.col(text_col).cast("string"), F.lit("")), OPEN + CLOSE, OTHER + OTHER)
    none = F.array().cast("array<struct<s:int,e:int,n:int>>")
    # Cheap tests first: most texts hold none of the words, so the costly patterns never run on them.
    low = F.lower(F.col("__t"))
    has_word = reduce(lambda p, w: p | low.contains(w), ASSIGN_WORDS[1:], low.contains(ASSIGN_WORDS[0]))
    long_hex, long_run = F.col("__t").rlike("[0-9a-f]{%d}" % HEX_LEAST), F.col("__free").rlike(RUN)
    out = docs.withColumn("__t", text)
    kinds = (
        ("__assign", has_word, ASSIGN, "1", ASSIGN_LEAST),
        ("__access", F.col("__t").contains("AKIA"), ACCESS, "0", ACCESS_LEAST),
        ("__hex", long_hex, "[0-9a-f]{%d,}" % HEX_LEAST, "0", HEX_LEAST),
    )
    for name, there, pattern, group, least in kinds:
        out = out.withColumn(name, F.when(there, _at_least(_with_spans(F.col("__t"), pattern, group), least)).otherwise(none))
    ratios, threshold = _literal(model.ratios), model.threshold
    out = out.withColumn("__free", F.col("__t"))
    for name, _, pattern, group, least in kinds:
        out = out.withColumn("__free", F.when((F.size(name) > 0) & F.col("__free").rlike(RUN), _without(F.col("__free"), pattern, group, least)).otherwise(F.col("__free")))
    out = out.withColumn("__run", F.when(long_run, _with_spans(F.col("__free"), RUN, "0")).otherwise(none))

    def found(r: Column) -> Column:
        run = F.substring(F.col("__t"), r["s"] + 1, r["e"] - r["s"])
        whole = F.when(_run_ratio(run, ratios) > threshold, F.array(r)).otherwise(none)
        return F.transform(F.array(_stretches(run, r["s"], ratios, threshold)), lambda parts: F.when(F.size(parts) > 0, parts).otherwise(whole))[0]

    out = out.withColumn("__markov", F.when(F.size("__run") > 0, F.flatten(F.transform("__run", found))).otherwise(none))

    def tagged(name: str, rank: int, kind: str) -> Column:
        return F.transform(name, lambda m: F.struct(m["s"].alias("s"), F.lit(rank).alias("k"), m["e"].alias("e"), F.lit(kind).alias("kind")))

    spans = F.concat(tagged("__assign", 0, "assign"), tagged("__access", 1, "access"), tagged("__hex", 2, "hex"), tagged("__markov", 3, "markov"))
    return out.withColumn("__spans", F.array_sort(spans)).drop("__t", "__free", "__run")


def _listed(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda m: F.concat_ws(":", m["kind"], m["s"].cast("string"), m["e"].cast("string"))), ",")


def scan(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """Per row: doc_id, counts of the base kinds, digest of the base spans, all spans as text, number of trained spans."""
    found = span_columns(docs.select("doc_id", F.col(text_col).alias("__text")), fit(docs, text_col), "__text")
    base = F.filter("__spans", lambda m: m["k"] < 3)
    return found.select(
        "doc_id",
        F.size("__assign").cast("long").alias("n_assign"),
        F.size("__access").cast("long").alias("n_access"),
        F.size("__hex").cast("long").alias("n_hex"),
        F.sha2(_listed(base), 256).alias("base_sha256"),
        _listed(F.col("__spans")).alias("spans"),
        F.size("__markov").cast("long").alias("n_markov"),
    )


def redact(docs: DataFrame, mask: str = "[SECRET]") -> DataFrame:
    """The documents with every span replaced by ``mask``; overlapping spans become one. ``n_chars``, if there, follows the new text."""
    whole = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"))
    found = span_columns(whole, fit(docs), "row.text")
    text = F.col("row.text")

    # Of spans that overlap, the first starts the mask and the greatest end so far ends it.
    def step(state: Column, m: Column) -> Column:
        pieces = F.concat(state["out"], F.array(F.substring(text, state["at"] + 1, m["s"] - state["at"]), F.lit(mask)))
        return F.struct(F.greatest(state["at"], m["e"]).alias("at"), F.when(m["s"] >= state["at"], pieces).otherwise(state["out"]).alias("out"))

    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("out"))
    clean = F.aggregate("__spans", start, step, lambda s: F.concat(F.array_join(s["out"], ""), F.substring(text, s["at"] + 1, F.length(text))))
    some = F.size("__spans") > 0
    out = found.withColumn("__clean", F.when(some, clean).otherwise(text))
    columns = {c: F.col("row").getField(c) for c in docs.columns} | {"text": F.col("__clean")}
    if "n_chars" in docs.columns:
        columns["n_chars"] = F.when(some, F.length("__clean").cast("long")).otherwise(F.col("row.n_chars"))
    return out.select(*[columns[c].alias(c) for c in docs.columns])
