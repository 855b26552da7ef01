"""Benchmark decontamination by template canonicalisation (DataFrame functions only).

Texts become words; a run of numbers, a run of names, and a unit after a number each become one typed placeholder, so a question
with other numbers or names, of whatever number of words, has the same template. All rolling windows of the documents are joined
by hash with all rolling windows of the benchmark: any common run of a block is a hit. Items of less than two blocks have blocks
of half their words, items of less than one block are one block. Hits of one document and item whose offsets lie close together are one
place, so words inserted into or dropped from a passage do not split it. There the templates are compared word by word, at the
offset of the longest run of hits and, near other hits, at theirs; slots must be filled consistently: one value of the item,
one value of the document.

Edge cases: null and empty texts have no words and match nothing; windows of placeholders only are no evidence and are left out,
so an item of placeholders only matches nothing; a null id is an id like others; repeated rows give repeated results; rows with one id
and different texts are different documents; an empty benchmark or an empty corpus gives no rows; extra columns are ignored.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut

#: Units of measure that follow a number.
UNITS = ("km", "kg", "cm", "mm", "m", "g", "lb", "lbs", "oz", "mile", "miles", "mph", "meter", "meters", "metre", "metres", "feet", "foot", "inch", "inches", "second", "seconds", "minute", "minutes", "hour", "hours", "day", "days", "week", "weeks", "month", "months", "year", "years", "dollar", "dollars", "euro", "euros", "cent", "cents", "percent", "liter", "liters", "litre", "litres", "degree", "degrees")
NUMBER, NAME, UNIT = "\u0002", "\u0001", "\u0003"
JOINED, END = "\u0004", "\u0005"
BLOCK = 6
#: What is broadcast has at most this many rows (windows of items, items, offsets with hits) and, of items, bytes.
BROADCAST_ROWS, BROADCAST_BYTES = 500_000, 64 << 20
_UNITS = "|".join(UNITS)


def marked(text: Column | str) -> Column:
    """Lower-case words, each between single spaces, names marked: capitalised words that follow a word, a comma or a colon."""
    text = F.translate(text, NUMBER + NAME + UNIT + JOINED + END, " " * 5)
    text = F.regexp_replace(text, r"(?=\p{Lu}\p{Ll})(?<=[\p{L}\p{N},;:]\s)", NAME)
    text = F.regexp_replace(text, r"[.,](?<=\p{N}[.,])(?=\p{N})", "")
    return F.lower(F.regexp_replace(F.concat(F.lit(" "), text, F.lit(" ")), f"[^\\p{{L}}\\p{{N}}{NAME}]+", " "))


def template(words: Column) -> Column:
    """Canonical words of marked text: an array, empty without words.

    Runs are matched possessively: Java's other repetitions of a group recurse once a word, and a long run overflows the stack.
    """
    out = F.regexp_replace(words, f" {NAME}[^ ]*+(?: {NAME}[^ ]*+)*+", f" {NAME}")
    out = F.regexp_replace(out, r" \p{N}++(?= )(?: \p{N}++(?= ))*+", f" {NUMBER}")
    out = F.regexp_replace(out, f"{NUMBER} (?:{_UNITS})(?: per (?:{_UNITS}))?(?= )", f"{NUMBER} {UNIT}")
    return F.filter(F.split(F.trim(out), " "), lambda w: w != "")


def slots(words: Column) -> Column:
    """The words behind each canonical word of marked text, runs joined."""
    joined = lambda c, mark: F.translate(F.replace(c, F.lit(f"{END} {mark}"), F.lit(JOINED)), END, "")
    out = joined(F.regexp_replace(words, f" ({NAME}[^ ]*)(?= )", f" $1{END}"), NAME)
    out = joined(F.regexp_replace(out, r" (\p{N}+)(?= )", f" {NUMBER}$1{END}"), NUMBER)
    out = F.regexp_replace(out, f"({NUMBER}[^ ]* (?:{_UNITS})) per (?=(?:{_UNITS}) )", f"$1{JOINED}per{JOINED}")
    return F.filter(F.split(F.trim(out), " "), lambda w: w != "")


def _windows(df: DataFrame, words: str, size: int, *keep: str) -> DataFrame:
    """Rows (keep..., i, size, h), one for each window of ``size`` words."""
    at = df.select(*keep, words, F.explode(F.when(F.size(words) >= size, F.sequence(F.lit(0), F.size(words) - size))).alias("i"))
    return at.select(*keep, "i", F.lit(size).alias("size"), F.xxhash64(*(F.get(words, F.col("i") + k) for k in range(size))).alias("h"))


def leaks(docs: DataFrame, benchmark: DataFrame, coverage: float = 0.6, block: int = BLOCK, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text") -> DataFrame:
    """(doc_id, text_hash, item_id, at, n_words, n_matched, coverage, n_slots, n_changed): places of documents that hold an item.

    ``at`` is the item's first canonical word among the document's, ``text_hash`` the xxhash64 of the text; ``n_changed`` counts slots filled
    otherwise than in the item. A place counts if at least ``coverage`` of the item's canonical words agree and the slots are consistent.
    """
    docs = docs.select(F.col(id_col).alias("doc_id"), F.xxhash64(text_col).alias("text_hash"), F.col(text_col).alias("text"))
    items = benchmark.select(F.col(item_col).alias("item_id"), marked(item_text_col).alias("m")).select(F.monotonically_increasing_id().alias("item"), "item_id", template(F.col("m")).alias("item_words"), slots(F.col("m")).alias("item_slots"))
    length = F.size("item_words")
    items = cut(items.where(length > 0).withColumn("block", F.when(length < block, length).otherwise(F.least(F.lit(block), F.greatest(F.floor(length / 2).cast("int"), F.lit(1))))))
    sizes = sorted(r["block"] for r in items.select("block").distinct().collect()) or [block]
    windows = []
    for size in sizes:
        own = _windows(items.where(F.col("block") == size), "item_words", size, "item", "item_words")
        windows.append(own.where(F.exists(F.slice("item_words", F.col("i") + 1, size), lambda y: ~y.isin(NUMBER, NAME, UNIT))).select("item", F.col("i").alias("j"), "size", "h"))
    windows = reduce(DataFrame.unionByName, windows)
    small = windows.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS
    held = items.agg(F.count("*"), F.sum(F.length(F.concat_ws(" ", "item_words", "item_slots")).cast("long"))).first()
    few = held[0] <= BROADCAST_ROWS and (held[1] or 0) * 4 <= BROADCAST_BYTES
    words = docs.select("doc_id", "text_hash", template(marked("text")).alias("w"))
    probes = reduce(DataFrame.unionByName, [_windows(words, "w", size, "doc_id", "text_hash") for size in sizes]) if len(sizes) > 1 else _windows(words, "w", sizes[0], "doc_id", "text_hash")
    found = probes.join(F.broadcast(windows) if small else windows, ["size", "h"])
    key = ["doc_id", "text_hash", "item"]
    runs = cut(found.groupBy(*key, (F.col("i") - F.col("j")).alias("at")).agg(F.min("j").alias("lo"), F.max(F.col("j") + F.col("size")).alias("hi")))
    one = items.select("item", F.size("item_words").alias("n"), "block")
    order = Window.partitionBy(*key).orderBy("at")
    near = F.col("at") - F.lag("at").over(order) <= F.greatest(F.lit(2), F.floor(F.col("n") * (1 - coverage) / 2))
    hits = runs.limit(BROADCAST_ROWS + 1).count()
    runs = runs.join(F.broadcast(one) if few else one, "item").withColumn("new", F.when(near, 0).otherwise(1)).withColumn("place", F.sum("new").over(order))
    spread = F.struct((F.col("lo") - F.col("hi")).alias("less"), "at", "lo", "hi")
    places = runs.groupBy(*key, "place").agg(F.sort_array(F.collect_list(spread)).alias("runs"))
    places = F.broadcast(places) if hits <= BROADCAST_ROWS else places
    same = lambda a, b: F.col(f"a.{b}").eqNullSafe(F.col(f"b.{b}"))
    ids = places.select("doc_id", "text_hash").distinct()
    ids = F.broadcast(ids) if hits <= BROADCAST_ROWS else ids
    texts = docs.alias("a").join(ids.alias("b"), same("a", "doc_id") & same("a", "text_hash"), "left_semi")
    texts = texts.select("doc_id", "text_hash", marked("text").alias("m")).select("doc_id", "text_hash", template(F.col("m")).alias("words"), slots(F.col("m")).alias("slots"))
    at = texts.alias("a").join(places.alias("b"), same("a", "doc_id") & same("a", "text_hash")).select("a.*", "b.item", "b.runs")
    at = at.join(F.broadcast(items) if few else items, "item")
    # Each word of the item is compared at the offset of the longest run of hits, and at another's offset near its own hits.
    main, reach = F.element_at("runs", 1)["at"], F.col("block")
    agrees = lambda j: lambda r: (F.get("item_words", j) == F.get("words", j + r["at"])) & (j + r["at"] >= 0) & ((r["at"] == main) | ((j >= r["lo"] - reach) & (j < r["hi"] + reach)))
    index = F.sequence(F.lit(0), F.size("item_words") - 1)
    at = at.withColumn("agree", F.filter(F.transform(index, lambda j: F.struct(j.alias("j"), (j + F.get(F.filter("runs", agrees(j)), F.lit(0))["at"]).alias("i"))), lambda x: x["i"].isNotNull()))
    slot = F.filter("agree", lambda x: F.get("item_words", x["j"]).isin(NUMBER, NAME, UNIT))
    at = at.withColumn("pairs", F.transform(slot, lambda x: F.struct(F.get("item_slots", x["j"]).alias("x"), F.get("slots", x["i"]).alias("y"))))
    consistent = F.size(F.array_distinct("pairs")) == F.size(F.array_distinct(F.transform("pairs", lambda p: p["x"])))
    return at.where((F.size("agree") >= F.ceil(F.size("item_words") * coverage)) & consistent).select(
        "doc_id", "text_hash", "item_id", (main + 1).cast("long").alias("at"), F.size("item_words").cast("long").alias("n_words"), F.size("agree").cast("long").alias("n_matched"),
        (F.size("agree") / F.size("item_words")).alias("coverage"), F.size("pairs").cast("long").alias("n_slots"), F.size(F.filter("pairs", lambda p: p["x"] != p["y"])).cast("long").alias("n_changed"),
    )
