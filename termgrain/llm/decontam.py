"""Benchmark decontamination by template canonicalisation, in DataFrame functions only.

A text's white-space tokens lose the punctuation around them and become template tokens: numbers, names
and units turn into typed placeholders, everything else is lower-cased.  Windows of eight template tokens of
the benchmark are hash-joined with those of the documents.  Where a window holds placeholders, the values
that stood there must be consistent: two slots of the benchmark that held the same value hold the same
value in the document, and different ones different ones.  So a question whose numbers or names were
exchanged is still met, and a chance agreement of placeholders is not.

Windows whose tokens are more than half placeholders say too little as templates;
they are met by their exact tokens instead, lower-cased, with the punctuation around words taken off.

A document leaks an item if met windows cover at least half of the item's template windows or of all its windows,
or if windows met at one displacement run on over at least ``LEAST_RUN`` tokens of the item, whatever its length.

Cases: null texts count as empty and leak nothing; items and texts without tokens have no windows; items of
fewer than eight tokens have one window, the whole item; bare punctuation is no token, and an item of nothing
else is never leaked; every distinct text of a doc_id is judged on its own; rows without a
doc_id are passed over unless ``null_ids`` is set; repeated item_ids count as one item whose windows are pooled;
empty tables give empty results; other columns are ignored.

The benchmark's windows are broadcast if there are at most ``BROADCAST_WINDOWS``; beyond, the join shuffles.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .store import free_name, written

WINDOW = 8
LEAST_COVERAGE = 0.5
LEAST_RUN = 20
BROADCAST_WINDOWS = 50_000
#: Distinct tokens of a benchmark up to these many stand in the plan as a set, so that windows without them needn't
#: be hashed; with more all windows are.
LITERAL_TOKENS = 20_000
UNITS = "mm cm m km in ft yd mi mg g kg t lb oz ml l s sec secs min mins h hr hrs hour hours minute minutes second seconds day days week weeks month months year years percent dollars dollar euros euro cents miles meters metres kilometers kilometres grams kilograms liters litres inches feet pounds".split()
_PLACES = ("<num>", "<unit>", "<name>")
#: Marks that the canonical text puts before the tokens that are names and units.
_NAME, _UNIT = "\u0001", "\u0002"


def canonical(text: Column) -> Column:
    """The text with names and units marked, and without the punctuation around tokens.

    A name is a capitalised word that neither begins the text nor follows the end of a sentence; a unit
    follows a number."""
    text = F.translate(F.coalesce(text, F.lit("")), _NAME + _UNIT, "")
    text = F.regexp_replace(text, r"\p{Lu}(?<=[^.!?:|\s]\s\p{Lu})(?=\p{Ll})", _NAME + "$0")
    text = F.when(text.rlike("[0-9]"), F.regexp_replace(text, r"(?<=[0-9])[%.,]*\s(?i)(" + "|".join(UNITS) + r")\b", " " + _UNIT + "$1")).otherwise(text)
    keep = r"\p{L}\p{N}\s" + _NAME + _UNIT
    return F.regexp_replace(text, rf"[^{keep}]++(?!\S)|(?<!\S)[^{keep}]++", "")


def _split(text: Column) -> Column:
    return F.split(F.trim(F.regexp_replace(text, r"[\x09-\x0D]", " ")), " +")


def raw_tokens(text: Column) -> Column:
    """The tokens of a canonical text, with their marks; one empty token for a blank text."""
    return _split(text)


def template_tokens(text: Column) -> Column:
    """The same tokens with placeholders for numbers, units and names, lower-cased."""
    marked = F.regexp_replace(text, _NAME + r"\S+", _PLACES[2])
    marked = F.when(text.rlike("[0-9]"), F.regexp_replace(F.regexp_replace(marked, r"(?<!\S)[0-9]\S*", _PLACES[0]), _UNIT + r"\S+", _PLACES[1])).otherwise(marked)
    return _split(F.lower(marked))


def exact_tokens(text: Column) -> Column:
    """As many tokens of the text as it stands: lower-cased, without the punctuation around them."""
    text = F.translate(F.coalesce(text, F.lit("")), _NAME + _UNIT, "")
    text = F.regexp_replace(text, r"[^\p{L}\p{N}\s]++(?!\S)|(?<!\S)[^\p{L}\p{N}\s]++", "")
    return _split(F.lower(text))


def with_template(df: DataFrame, text: str = "text") -> DataFrame:
    """Adds ``raw`` (tokens), ``template`` (as many template tokens) and ``exact``."""
    df = df.withColumn("plain", canonical(F.col(text)))
    return df.withColumns({"raw": raw_tokens(F.col("plain")), "template": template_tokens(F.col("plain")), "exact": exact_tokens(F.col(text))}).drop("plain")


def _row_key(text: Column) -> Column:
    return F.xxhash64(text.cast("string"))


def _hash(piece: Column, exact: bool) -> Column:
    return F.xxhash64(F.lit("="), piece) if exact else F.xxhash64(piece)


def _window_hashes(template: Column, width: int, known: Column | None, exact: bool = False) -> Column:
    """(pos, hash) of the windows of ``width`` template (or exact) tokens; none for shorter texts.

    ``known``: for each token whether the benchmark has it at all; a window that holds an unknown token at
    its ends or in its middle can't match and isn't hashed."""
    last = F.size(template) - width
    places = F.when(last >= 0, F.sequence(F.lit(0), last)).otherwise(F.array().cast("array<int>"))
    if known is not None:
        at = sorted({0, width // 2, width - 1})
        places = F.filter(places, lambda i: sum((F.get(known, i + k).cast("int") for k in at[1:]), F.get(known, i).cast("int")) == len(at))
    return F.transform(places, lambda i: F.struct(i.alias("pos"), _hash(F.slice(template, i + 1, width), exact).alias("hash")))


def _slots(raw: Column, template: Column, at: Column, width: Column) -> Column:
    """(kind, value) of every placeholder of a window, in order; the window begins at ``at`` (from 0)."""
    return F.filter(
        F.transform(F.sequence(F.lit(0), width - 1), lambda k: F.struct(F.get(template, at + k).alias("kind"), F.get(raw, at + k).alias("value"))),
        lambda s: s["kind"].isin(*_PLACES),
    )


def _consistent(left: Column, right: Column) -> Column:
    """Same kinds in the same order, and a one-to-one correspondence of the values of each kind."""
    return (F.size(left) == F.size(right)) & F.forall(
        F.sequence(F.lit(0), F.size(left)),
        lambda i: (i == F.size(left)) | F.forall(
            F.sequence(F.lit(0), F.size(left)),
            lambda j: (j >= F.size(left)) | (F.get(left, i)["kind"] != F.get(left, j)["kind"]) | ((F.get(left, i)["value"] == F.get(left, j)["value"]) == (F.get(right, i)["value"] == F.get(right, j)["value"])),
        ),
    )


def benchmark_windows(benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """(item_id, part, width, at, exact, hash, piece of template or exact tokens, slots) of the windows; ``part`` tells the
    texts of an item apart."""
    items = benchmark.select("item_id", F.col("text").cast("string").alias("text")).withColumn("part", _row_key(F.col("text")))
    template = with_template(items)
    usable = 2 * F.size(F.filter("piece", lambda t: t.isin(*_PLACES) | (t == ""))) <= F.col("width")
    template = template.where(F.col("template") != F.array(F.lit("")))
    template = template.withColumn("width", F.least(F.lit(window), F.size("template"))).withColumn("at", F.explode(F.expr("sequence(0, size(template) - width)")))
    template = template.withColumn("piece", F.expr("slice(template, at + 1, width)")).withColumn("exact_piece", F.expr("slice(exact, at + 1, width)"))
    slots = _slots(F.col("raw"), F.col("template"), F.col("at"), F.col("width"))
    plain = template.where(usable).select("item_id", "part", "width", "at", F.lit(False).alias("exact"), _hash(F.col("piece"), False).alias("hash"), "piece", slots.alias("slots"))
    kind = plain.schema["slots"].dataType
    exact = template.where(~usable).select("item_id", "part", "width", "at", F.lit(True).alias("exact"), _hash(F.col("exact_piece"), True).alias("hash"), F.col("exact_piece").alias("piece"), F.array().cast(kind).alias("slots"))
    return plain.unionByName(exact)


def _longest(places: Column) -> Column:
    """How many numbers the longest run of consecutive ones in an array of distinct ints has."""
    state = lambda last, run, best: F.struct(last.cast("int").alias("last"), run.cast("int").alias("run"), best.cast("int").alias("best"))

    def step(a, p):
        run = F.when(p == a["last"] + 1, a["run"] + 1).otherwise(1)
        return state(p, run, F.greatest(a["best"], run))

    return F.aggregate(F.array_sort(places), state(F.lit(-2), F.lit(0), F.lit(0)), step, lambda a: a["best"])


def _leaking(docs: DataFrame, benchmark: DataFrame, window: int, least_coverage: float, least_run: int, null_ids: bool) -> DataFrame:
    """The rows of ``leaks``, each with ``row``, the key of its text."""
    spark = docs.sparkSession
    target = written(benchmark_windows(benchmark, window), "benchmark-windows")
    size = target.groupBy("width", "exact").count().collect()  # at most twice ``window`` rows
    n_windows = sum(r["count"] for r in size)
    if not n_windows:
        return spark.createDataFrame([], "doc_id long, row long, item_id long, n_windows long, n_met long, coverage double")
    total = target.groupBy("item_id").agg(F.count_distinct("hash").alias("n_windows"), F.count_distinct(F.when(~F.col("exact"), F.col("hash"))).alias("n_template"))
    fit = F.broadcast if n_windows <= BROADCAST_WINDOWS else (lambda df: df)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    if not null_ids:
        texts = texts.where("doc_id is not null")
    texts = texts.withColumn("row", _row_key(F.col("text")))
    own_tokens = {exact: target.where(F.col("exact") == exact).select(F.explode("piece").alias("t")).distinct() for exact in sorted({r["exact"] for r in size})}
    known = {}
    for exact, own in own_tokens.items():
        some = [r["t"] for r in own.limit(LITERAL_TOKENS + 1).collect()]
        known[exact] = some if len(some) <= LITERAL_TOKENS else None

    def tokens(exact: bool) -> DataFrame:
        own = texts.select("doc_id", "row", exact_tokens(F.col("text")).alias("tokens")) if exact else texts.select("doc_id", "row", canonical(F.col("text")).alias("plain")).select("doc_id", "row", template_tokens(F.col("plain")).alias("tokens"))
        return own.withColumn("known", F.transform("tokens", lambda t: t.isin(known[exact]))) if known[exact] is not None else own

    found = None
    for exact, width in sorted((r["exact"], r["width"]) for r in size):
        own = target.where((F.col("width") == width) & (F.col("exact") == exact)).select("hash").distinct()
        # the outer form: else Spark infers a filter on the array's size, which repeats the work below it
        met = tokens(exact).select("doc_id", "row", F.explode_outer(_window_hashes(F.col("tokens"), width, F.col("known") if known[exact] is not None else None, exact)).alias("w")).select("doc_id", "row", "w.pos", "w.hash").join(fit(own), "hash", "left_semi")
        met = met.select("doc_id", "row", F.struct("pos", F.lit(width).alias("width"), F.lit(exact).alias("exact")).alias("m"))
        found = met if found is None else found.unionByName(met)
    # of every text the places of its met windows, no more than it has tokens; items come in only afterwards
    places = found.groupBy(F.col("doc_id").alias("met_id"), F.col("row").alias("met_row")).agg(F.collect_set("m").alias("met"))
    again = with_template(texts.join(places, (F.col("row") == F.col("met_row")) & F.col("doc_id").eqNullSafe(F.col("met_id")))).drop("text")
    window_at = lambda x, m: F.when(m["exact"], F.slice(x["exact"], m["pos"] + 1, m["width"])).otherwise(F.slice(x["template"], m["pos"] + 1, m["width"]))
    slots_at = lambda x, m: F.filter(_slots(x["raw"], x["template"], m["pos"], m["width"]), lambda _: ~m["exact"])
    # the one-element array binds the tokens, which every window would else compute again
    bound = F.array(F.struct("raw", "template", "exact", "met"))
    held = F.transform(bound, lambda x: F.transform(x["met"], lambda m: F.struct(m["pos"].alias("pos"), m["width"].alias("width"), m["exact"].alias("exact"), window_at(x, m).alias("own_piece"), slots_at(x, m).alias("own_slots"))))[0]
    windows = again.select("doc_id", "row", F.explode_outer(held).alias("m")).select("doc_id", "row", "m.*")
    windows = windows.withColumn("hash", F.when(F.col("exact"), _hash(F.col("own_piece"), True)).otherwise(_hash(F.col("own_piece"), False)))
    met = windows.join(fit(target), ["hash", "width", "exact"]).where((F.col("own_piece") == F.col("piece")) & _consistent(F.col("slots"), F.col("own_slots")))
    pairs = F.zip_with("slots", "own_slots", lambda b, d: F.struct(b["kind"].alias("kind"), b["value"].alias("left"), d["value"].alias("right")))
    verified = met.select("doc_id", "row", "item_id", "part", "at", "width", (F.col("pos") - F.col("at")).alias("shift"), "exact", "hash", pairs.alias("pairs"))
    literal = F.forall("pairs", lambda p: p["left"] == p["right"])
    window_of = F.struct("hash", "exact")
    aligned = verified.groupBy("doc_id", "row", "item_id", "part", "shift").agg(
        F.collect_set(window_of).alias("windows"), F.collect_set(F.when(literal, window_of)).alias("literal_windows"),
        F.collect_set("at").alias("places"), F.collect_set(F.when(literal, F.col("at"))).alias("literal_places"),
        F.max("width").alias("width"), F.array_distinct(F.flatten(F.collect_list("pairs"))).alias("pairs"),
    )
    # windows at one displacement of an item must agree on which value stands for which; where they don't, those
    # met word by word are left
    one_way = lambda side: F.size(F.array_distinct(F.transform("pairs", lambda p: F.struct(p["kind"], p[side])))) == F.size("pairs")
    agree = one_way("left") & one_way("right")
    pick = lambda all_, some: F.when(agree, F.col(all_)).otherwise(F.col(some))
    judged = aligned.select("doc_id", "row", "item_id", pick("windows", "literal_windows").alias("windows"), _longest(pick("places", "literal_places")).alias("run"), "width").where(F.size("windows") > 0)
    counted = judged.groupBy("doc_id", "row", "item_id").agg(F.array_distinct(F.flatten(F.collect_list("windows"))).alias("windows"), F.max(F.col("run") + F.col("width") - 1).alias("run"))
    counted = counted.select("doc_id", "row", "item_id", "run", F.size("windows").cast("long").alias("n_met"), F.size(F.filter("windows", lambda w: ~w["exact"])).alias("n_met_template"))
    share = F.greatest(F.col("n_met") / F.col("n_windows"), F.when(F.col("n_template") > 0, F.col("n_met_template") / F.col("n_template")))
    joined = counted.join(fit(total), "item_id").withColumn("coverage", F.round(share, 6))
    return joined.where((F.col("coverage") >= least_coverage) | (F.col("run") >= least_run)).select("doc_id", "row", "item_id", "n_windows", "n_met", "coverage")


def leaks(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, least_coverage: float = LEAST_COVERAGE, least_run: int = LEAST_RUN, null_ids: bool = False) -> DataFrame:
    """(doc_id, item_id, n_windows, n_met, coverage): one row for every leaked item of every document.

    ``coverage`` is the greater of the shares met of all windows and of the template windows."""
    return _leaking(docs, benchmark, window, least_coverage, least_run, null_ids).drop("row")


def without_leaks(docs: DataFrame, benchmark: DataFrame, null_ids: bool = False) -> DataFrame:
    """The rows of ``docs``, all columns, that leak no item; those without a doc_id stay unless ``null_ids`` is set."""
    name, row = free_name(docs, "leaking_id"), free_name(docs, "leaking_row")
    found = _leaking(docs, benchmark, WINDOW, LEAST_COVERAGE, LEAST_RUN, null_ids)
    leaking = found.select(F.col("doc_id").alias(name), F.col("row").alias(row)).distinct()
    return docs.join(leaking, (_row_key(docs["text"]) == F.col(row)) & docs["doc_id"].cast("long").eqNullSafe(F.col(name)), "left_anti")
