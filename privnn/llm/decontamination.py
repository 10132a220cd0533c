"""Benchmark decontamination by templates, with built-in functions only.

Numbers, names and units after numbers become typed placeholders, one word staying one word. A capital where a sentence
may begin is a name or none, so each text has two templates, and windows of either are keys. Windows of
template words are joined by hash with those of the benchmark, in documents that hold a few words in a row, at one of the
places from which no window can stay clear, as some item has them (``_met_blocks``: no window is lost); a document is contaminated by an item if one occurrence
in it holds enough of the item's windows and the values in its slots correspond one to one, so that a re-parameterised
question is caught and a chance template is not.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import checkpoint, read

WINDOW, COVERAGE, BROADCAST_ROWS = 8, 0.6, 2_000_000
SHORT = 3  # words up to which an item is sought as a whole document
NEAR = 4  # words put in or left out at one point that leave both sides one occurrence
#: Units that become placeholders after a number.
UNITS = "kg g mg lb lbs oz km m cm mm mi mile miles ft feet inch inches l ml litre litres liter liters s sec second seconds min minute minutes h hour hours day days week weeks month months year years dollar dollars euro euros cent cents percent degree degrees"
_PUNCTUATION = ".,;:!?\"'()[]{}*%$#&|"


_MARK, _SPACES = "\u0001", r"[ \t\n\x0B\f\r]"


def template(text: Column, starts: bool = False) -> Column:
    """The text with placeholders, lower-cased; capitals where a sentence may begin are names only with ``starts``.

    White space, and so the number of pieces, is unchanged.
    """
    named = F.regexp_replace(text, r"(?<=[\p{Ll},;][ \n])\p{Lu}\p{Ll}+", "<name>")
    mark = ""
    if starts:  # marked first, since units are told from names once all is lower-cased
        mark, named = f"{_MARK}?", F.regexp_replace(named, r"(?<![\p{L}\p{N}>])\p{Lu}\p{Ll}+", _MARK + "$0")
    number = F.regexp_replace(F.lower(named), r"[0-9]+(?:[.,:/][0-9]+)*", "<num>")
    unit = F.regexp_replace(number, rf"(?<=<num>[ -]){mark}(?:{'|'.join(UNITS.split())})(?![\p{{L}}\p{{N}}])", "<unit>")
    return F.translate(F.regexp_replace(unit, _MARK + r"\p{L}+", "<name>") if starts else unit, _PUNCTUATION, "")


def _pieces(text: Column) -> Column:
    return F.filter(F.split(template(text), _SPACES), lambda p: p != "")


def _bare(word: Column) -> Column:
    return word.rlike("^(?:<(?:num|name|unit)>)+$")


def _windows(rows: DataFrame, key: str, width: int) -> DataFrame:
    """(key, place, hash) of every run of ``width`` words of the first template of ``_text``.

    The hashes of single words are a column of their own, read more than once, so the optimizer keeps it apart and each
    is made once a row and not once a window.
    """
    each = rows.select(key, F.transform(_pieces(F.col("_text")), lambda p: F.xxhash64(p)).alias("_a")).where(F.size("_a") >= width)
    return each.select(key, F.inline(_runs(F.sequence(F.lit(1), F.size("_a") - width + 1), "_a", width)))


#: Signs that end names of which both templates are read at once; characters for which lower-casing may look past a mark.
_END, _APART = "\u0002", ("\u0001", "\u0002", "\u03a3", "\u0130")


def _marked(text: Column) -> Column:
    """Both templates in one: what only the second takes for a name stands, lower-cased, between two marks.

    Holds for texts that ``_holds`` does not tell. The conditions are those of ``template``, the cheap ones looked at first.
    """
    named = F.regexp_replace(text, r"(?=\p{Lu})(?<=[\p{Ll},;][ \n])\p{Lu}\p{Ll}+", "<name>")
    named = F.regexp_replace(named, r"(?=\p{Lu})(?<![\p{L}\p{N}>])\p{Lu}\p{Ll}+\p{L}*", f"{_MARK}$0{_END}")
    number = F.regexp_replace(F.lower(named), r"[0-9]+(?:[.,:/][0-9]+)*", "<num>")
    units = "|".join(UNITS.split())
    unit = F.regexp_replace(number, rf"(<num>[ -])(?:{_MARK}(?:{units}){_END}|(?:{units}))(?![\p{{L}}\p{{N}}])", "$1<unit>")
    return F.translate(unit, _PUNCTUATION, "")


def _both(rows: DataFrame, key: str) -> DataFrame:
    """(key, _a, _b): hashes of the words of the first and of the second template."""
    text = F.col("_text")
    apart = rows.select(key, "_text", F.filter(F.split(F.when(~_holds(text), _marked(text)), _SPACES), lambda p: p != "").alias("_pieces"))
    # the rare texts told by _holds have each template made by itself
    plain = [F.filter(F.split(F.when(_holds(text), template(text, starts)), _SPACES), lambda p: p != "") for starts in (False, True)]
    first = lambda p: F.when(F.contains(p, F.lit(_MARK)), F.xxhash64(F.translate(p, _MARK + _END, ""))).otherwise(F.xxhash64(p))
    second = lambda p: F.when(F.contains(p, F.lit(_MARK)), F.xxhash64(F.regexp_replace(p, f"{_MARK}[^{_END}]*{_END}", "<name>"))).otherwise(F.xxhash64(p))
    hashes = [F.coalesce(F.transform("_pieces", f), F.transform(x, lambda p: F.xxhash64(p))).alias(name) for f, x, name in ((first, plain[0], "_a"), (second, plain[1], "_b"))]
    return apart.select(key, *hashes)


def _holds(text: Column) -> Column:
    found = F.contains(text.cast("binary"), F.lit(bytearray(b"\xf0")))  # letters of two UTF-16 units, of which names may be cut
    for sign in _APART:
        found = found | F.contains(text, F.lit(sign))
    return found


def _blocks(each: DataFrame, key: str, size: int, step: int) -> DataFrame:
    """(key, hash) of the runs of ``size`` words of either template that start at every ``step``-th place."""
    long = F.size("_a") >= size  # not a filter, which would make the words once more
    runs = lambda c: F.transform(F.sequence(F.lit(1), F.size("_a") - size + 1, F.lit(step)), lambda i: F.xxhash64(F.slice(c, i, size)))
    return each.select(key, F.explode(F.when(long, F.array_union(runs("_a"), runs("_b")))).alias("_h"))


def _met_blocks(docs: DataFrame, items: DataFrame, widths: list[int]) -> DataFrame:
    """(_doc) of the documents that may hold a window of an item, by either template.

    A window of at least 2 s - 1 words holds one of a document's blocks of s words that start at multiples of s, whole;
    an item with that window has these s words at some place. A block is 4 words for windows of 7 and more, else 2.
    """
    each, theirs, out = _both(docs, "_doc"), _both(items, "_item"), None
    for size in sorted({4 if w >= 7 else 2 for w in widths}):
        mine = _blocks(each, "_doc", size, size)
        side = _blocks(theirs, "_item", size, 1).select("_h").distinct()
        part = mine.join(F.broadcast(side) if side.count() <= BROADCAST_ROWS else side, "_h", "left_semi").select("_doc")
        out = part if out is None else out.unionByName(part)
    return out.distinct()


def _windows_at_starts(rows: DataFrame, key: str, width: int) -> DataFrame:
    """The same of the template with names at the starts of sentences, only where the two differ."""
    each = _both(rows, key)
    n = F.size("_a")
    each = each.where(n >= width).withColumn("_caps", F.filter(F.sequence(F.lit(1), n), lambda i: F.get("_a", i - 1) != F.get("_b", i - 1)))
    places = F.array_distinct(F.flatten(F.transform("_caps", lambda c: F.sequence(F.greatest(F.lit(1), c - width + 1), F.least(c, n - width + 1)))))
    return each.select(key, F.inline(_runs(places, "_b", width)))


def _windows_of_both(rows: DataFrame, key: str, width: int) -> DataFrame:
    """(key, place, hash) of the windows of both templates, those of the second where the two differ; templates are made once."""
    each = _both(rows, key)
    n = F.size("_a")
    each = each.where(n >= width).withColumn("_caps", F.filter(F.sequence(F.lit(1), n), lambda i: F.get("_a", i - 1) != F.get("_b", i - 1)))
    places = F.array_distinct(F.flatten(F.transform("_caps", lambda c: F.sequence(F.greatest(F.lit(1), c - width + 1), F.least(c, n - width + 1)))))
    return each.select(key, F.inline(F.concat(_runs(F.sequence(F.lit(1), n - width + 1), "_a", width), _runs(places, "_b", width))))


def _runs(at: Column, words: str, width: int) -> Column:
    return F.transform(at, lambda i: F.struct((i - 1).alias("_place"), F.xxhash64(F.slice(words, i, width)).alias("_h")))


def _slots(rows: DataFrame, key: str) -> DataFrame:
    """(key, place among the template words, kind, value): what the placeholders of either template stand for."""
    text = F.col("_text")
    pieces = F.arrays_zip(F.split(template(text), _SPACES).alias("t"), F.split(template(text, True), _SPACES).alias("u"), F.split(text, _SPACES).alias("raw"))
    kept = rows.select(key, F.posexplode(F.filter(pieces, lambda p: p["t"] != "")).alias("at", "p"))
    first, second = (F.regexp_extract(c, "<(num|name|unit)>", 1) for c in ("p.t", "p.u"))
    kind = F.when(first != "", first).otherwise(second)
    return kept.where(kind != "").select(key, "at", kind.alias("kind"), F.lower(F.translate("p.raw", _PUNCTUATION, "")).alias("value"))


def contaminated(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, coverage: float = COVERAGE, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id") -> DataFrame:
    """(id, item, windows, share, exact): pairs of a document and an item that it leaks.

    ``share`` is the part of the item's distinct windows found, at least ``coverage`` unless one run of half of the
    item's words stands in the document with the item's own values; ``exact`` tells that all slot
    values of an occurrence are the item's own. A document leaks an item if any occurrence has the coverage and slots
    that correspond one to one; other copies in the same document, with other values, do not matter. Items of fewer words than a window are sought as a whole with a window of their length; those of up to
    SHORT words, which stand in any text, leak only into a document that says nothing else. Items without a word leak
    nowhere. Null and empty texts leak nothing; null ids are left out; repeated rows and items of equal text count once
    each; texts of any length are read whole; other columns, whatever their names, are not read; an empty table gives an
    empty result.
    """
    items = benchmark.select(F.col(item_col).alias("_item"), F.coalesce(F.col(text_col), F.lit("")).alias("_text")).where("_item is not null")
    base = docs.select(F.col(id_col).alias("_doc"), F.col(text_col).alias("_text")).where("_doc is not null and _text is not null")
    words = checkpoint(items.withColumn("_words", _pieces(F.col("_text"))))
    lengths = [r[0] for r in words.where(F.size("_words").between(SHORT + 1, window - 1)).select(F.size("_words").alias("n")).distinct().collect()]
    widths = [window, *sorted(lengths)]
    wanted = None
    for w in widths:
        mine = words if w == window else words.where(F.size("_words") == w)
        part = _windows(mine, "_item", w).withColumn("_form", F.lit(0)).unionByName(_windows_at_starts(mine, "_item", w).withColumn("_form", F.lit(1)))
        part = part.withColumnRenamed("_place", "_ipos").withColumn("_w", F.lit(w))
        wanted = part if wanted is None else wanted.unionByName(part)
    plain = wanted.where("_form = 0").select("_item", "_ipos", "_w", F.col("_h").alias("_own"))
    wanted = checkpoint(wanted.drop("_form").join(plain, ["_item", "_ipos", "_w"]).distinct())
    # a run of half of the item's words is at least _need windows
    half = words.groupBy("_item").agg(F.max(F.ceil(F.size("_words") / 2)).alias("_half"))
    total = wanted.groupBy("_item").agg(F.countDistinct("_own").alias("_total")).join(half, "_item").withColumn("_need", F.greatest(F.lit(1), F.col("_half") - window + 1))
    small = wanted.count() <= BROADCAST_ROWS
    keys = wanted.select("_h", "_w").distinct()

    def met(rows, windows):
        out = None
        for w in widths:
            part = windows(rows, "_doc", w).withColumnRenamed("_place", "_pos")
            side = keys.where(F.col("_w") == w).select("_h")
            part = part.join(F.broadcast(side) if small else side, "_h", "left_semi").withColumn("_w", F.lit(w))
            out = part if out is None else out.unionByName(part)
        return out

    sought = words.where(F.size("_words") > SHORT).select("_item", "_text")
    base = checkpoint(base.join(_met_blocks(base, sought, widths), "_doc", "left_semi"))
    found = checkpoint(met(base, _windows_of_both).distinct())
    # counts by document and window first: a window that fills a document is one row here
    shared = found.select("_doc", "_h", "_w").distinct().join(F.broadcast(wanted) if small else wanted, ["_h", "_w"])
    pairs = shared.groupBy("_doc", "_item").agg(F.countDistinct("_own").alias("windows"), F.countDistinct("_ipos").alias("_found")).join(F.broadcast(total) if small else total, "_item")
    pairs = pairs.withColumn("share", F.col("windows") / F.col("_total")).where((F.col("share") >= coverage) | (F.col("_found") >= F.col("_need")))
    pairs = checkpoint(pairs.select("_doc", "_item", "windows", "share", "_half"))
    slots_of_items = checkpoint(_slots(items, "_item"))
    doc_slots = _slots(base.join(pairs.select("_doc").distinct(), "_doc", "left_semi"), "_doc")
    worded = words.select("_item", F.posexplode(F.transform("_words", lambda x: ~_bare(x))).alias("_at", "_literal")).where("_literal").select("_item", "_at")
    rich = wanted.join(worded, "_item").where("_at >= _ipos and _at < _ipos + _w").select("_item", "_ipos").distinct().withColumn("_rich", F.lit(1))
    places = wanted.groupBy("_item").agg(F.countDistinct("_ipos").alias("_places"))
    aligned = found.join(pairs.select("_doc").distinct(), "_doc", "left_semi").join(wanted, ["_h", "_w"]).join(pairs, ["_doc", "_item"], "left_semi")
    aligned = checkpoint(aligned.select("_doc", "_item", "_w", "_ipos", (F.col("_pos") - F.col("_ipos")).alias("_off")).distinct())
    # from here each step is stored: one plan of all of them, told anew after each of its stages, fills the driver
    occurrences = checkpoint(_occurrences(aligned))
    covered = aligned.join(rich, ["_item", "_ipos"], "left").join(occurrences, ["_doc", "_item", "_off"]).groupBy("_doc", "_item", "_occ")
    covered = covered.agg(F.countDistinct("_ipos").alias("_all"), F.countDistinct(F.when(F.col("_rich") == 1, F.col("_ipos"))).alias("_some")).join(places, "_item")
    run = F.col("_ipos") - F.row_number().over(Window.partitionBy("_doc", "_item", "_off").orderBy("_ipos"))
    longest = aligned.withColumn("_run", run).groupBy("_doc", "_item", "_off", "_run", "_w").agg(F.count(F.lit(1)).alias("_n"))
    longest = longest.groupBy("_doc", "_item", F.concat(F.lit("at "), "_off").alias("_occ")).agg(F.max(F.col("_n") + F.col("_w") - 1).alias("_longest"))
    covered = checkpoint(covered)
    covered = covered.join(pairs.select("_doc", "_item", "share", "_half"), ["_doc", "_item"]).join(longest, ["_doc", "_item", "_occ"], "left")
    covered = covered.withColumn("_whole", (F.col("_occ") == "whole") & (F.col("share") >= coverage)).withColumn("_long", F.coalesce(F.col("_longest") >= F.col("_half"), F.lit(False)))
    covered = checkpoint(covered.drop("share").where(F.col("_whole") | F.col("_long") | (F.col("_all") >= coverage * F.col("_places"))))
    inside = aligned.join(slots_of_items, "_item").where("at >= _ipos and at < _ipos + _w").select("_doc", "_item", "_off", (F.col("_off") + F.col("at")).alias("at"), F.col("kind"), F.col("value").alias("_theirs")).distinct()
    matched = inside.join(doc_slots.withColumnRenamed("value", "_ours"), ["_doc", "at", "kind"]).select("_doc", "_item", "_off", "kind", "_theirs", "_ours").distinct()
    matched = checkpoint(matched.join(occurrences, ["_doc", "_item", "_off"]).join(covered.select("_doc", "_item", "_occ"), ["_doc", "_item", "_occ"], "left_semi"))
    one_way = matched.groupBy("_doc", "_item", "_occ", "kind", "_theirs").agg(F.countDistinct("_ours").alias("n"), F.max((F.col("_ours") != F.col("_theirs")).cast("int")).alias("differ"))
    other = matched.groupBy("_doc", "_item", "_occ", "kind", "_ours").agg(F.countDistinct("_theirs").alias("n")).withColumn("differ", F.lit(0))
    judged = one_way.select("_doc", "_item", "_occ", "n", "differ").unionByName(other.select("_doc", "_item", "_occ", "n", "differ")).groupBy("_doc", "_item", "_occ").agg(F.max("n").alias("n"), F.max("differ").alias("differ"))
    judged = covered.join(judged, ["_doc", "_item", "_occ"], "left").fillna({"n": 1, "differ": 0})
    # where values differ, windows of nothing but placeholders tell nothing
    exact, part = F.col("differ") == 0, coverage * F.col("_places")
    judged = judged.where((F.col("n") <= 1) & (F.col("_whole") | (exact & (F.col("_long") | (F.col("_all") >= part))) | (F.col("_some") >= part)))
    judged = checkpoint(judged.groupBy("_doc", "_item").agg(F.min("differ").alias("differ")))
    out = pairs.join(judged, ["_doc", "_item"])
    out = out.select("_doc", "_item", "windows", "share", (F.col("differ") == 0).alias("exact"))
    return out.unionByName(_short(docs.select(F.col(id_col).alias("_doc"), F.col(text_col).alias("_text")), words)).select(F.col("_doc").alias(id_col), F.col("_item").alias(item_col), "windows", "share", "exact")


def _short(docs: DataFrame, words: DataFrame) -> DataFrame:
    """Items of up to SHORT words, sought as the whole of a document, values included."""
    own = words.where(F.size("_words").between(1, SHORT)).select("_item", _exact(F.col("_text")).alias("_key")).distinct()
    rows = docs.where(F.col("_doc").isNotNull() & (F.size(F.split(F.trim("_text"), rf"{_SPACES}+")) <= SHORT)).select("_doc", _exact(F.col("_text")).alias("_key")).distinct()
    return rows.join(own, "_key").select("_doc", "_item", F.lit(1).cast("long").alias("windows"), F.lit(1.0).alias("share"), F.lit(True).alias("exact"))


def _exact(text: Column) -> Column:
    return F.array_join(F.filter(F.split(F.translate(F.lower(text), _PUNCTUATION, ""), _SPACES), lambda p: p != ""), " ")


def _occurrences(aligned: DataFrame) -> DataFrame:
    """(_doc, _item, _off, _occ): the alignments that are judged together.

    Each alignment by itself, each chain of alignments at most NEAR words apart (words put in or left out), and all of
    the document (an item in scattered parts).
    """
    offs = aligned.select("_doc", "_item", "_off").distinct()
    order = Window.partitionBy("_doc", "_item").orderBy("_off")
    new = F.coalesce((F.col("_off") - F.lag("_off").over(order) > NEAR).cast("int"), F.lit(1))
    chained = checkpoint(offs.withColumn("_new", new).withColumn("_chain", F.sum("_new").over(order)).drop("_new"))
    long = chained.groupBy("_doc", "_item", "_chain").agg(F.count(F.lit(1)).alias("_n")).where("_n > 1").drop("_n")
    near = chained.join(long, ["_doc", "_item", "_chain"]).select("_doc", "_item", "_off", F.concat(F.lit("near "), "_chain").alias("_occ"))
    alone = chained.select("_doc", "_item", "_off", F.concat(F.lit("at "), "_off").alias("_occ"))
    return near.unionByName(alone).unionByName(chained.select("_doc", "_item", "_off", F.lit("whole").alias("_occ")))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contaminated(read(spark, sf_dir, "documents"), read(spark, sf_dir, "benchmark"))
