"""Benchmark decontamination by template canonicalisation.

Words are runs of letters and digits. A word that starts with a digit becomes a NUMBER placeholder, a title-case
word inside a sentence a NAME, a word of the unit list a UNIT; any other word stands for itself,
lower-cased. Windows of ``window`` words of this template are hashed on both sides and hash-joined;
hits are confirmed word by word. Along one alignment (document position minus item position) the
slots are then compared by type and value: equal names of the item are one person or place, so a
position of a name that does not go where more than half of the name's positions go is a clash, and
the windows over it are dropped. Equal numbers and units may be unrelated and are free at each
position. An item leaks into a document if the windows that are left cover at least ``cover`` of its
windows, or if windows in a row, left or with the same values, span ``run_words`` words, however long
the item is; with the same values (``verbatim``) or with others (``reparameterised``).

A word's placeholder depends on where its sentence starts, which a heading or a colon before a copy
changes, so every window is keyed by its words too, in a pass of its own: a verbatim window always joins.
Windows with fewer than ``literals`` plain words would match any table of numbers; they are keyed by
their words only.
Items shorter than the window are one window of all their words.

The benchmark's windows are broadcast if they are at most ``part_rows``. A larger benchmark's distinct window
hashes are, up to ``broadcast_keys`` of them, so that the documents' windows are filtered in their one
scan and the few left meet the items by a shuffle; beyond, the windows are filtered by a shuffle too. Windows leave
the scan as an id, a place and a hash; only hits are shuffled, and only documents whose hits could
reach the cover are read again to be confirmed.

Defined results: null or empty texts and items have no windows and match nothing; repeated rows of a
document count once; an empty table on either side gives an empty result; ids may repeat; other
columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut, small_side, unpacked, whole_rows

#: Units of measure that become a placeholder.
UNITS = ("mm", "cm", "km", "kg", "mg", "ml", "kb", "mb", "gb", "kmh", "mph", "inch", "inches", "feet", "foot", "mile", "miles", "meter", "meters", "metre", "metres", "gram", "grams", "kilogram", "kilograms", "pound", "pounds", "ounce", "ounces", "liter", "liters", "litre", "litres", "second", "seconds", "minute", "minutes", "hour", "hours", "day", "days", "week", "weeks", "month", "months", "year", "years", "dollar", "dollars", "cent", "cents", "euro", "euros", "percent", "degree", "degrees")
NUMBER, NAME, UNIT = 1, 2, 3


def words(df: DataFrame, key: Column, text: Column) -> DataFrame:
    """The key, and __w: runs of letters and digits, with a sentence's final mark still at its last word.

    The steps are projections of their own, so that nothing is computed twice in a row.
    """
    split = df.select(key, F.split(F.coalesce(text.cast("string"), F.lit("")), r"[^\p{L}\p{N}.!?]+").alias("__w"))
    ends = (F.col("__w")[0] == "") | (F.element_at("__w", -1) == "")  # only the first and the last can be empty
    return split.withColumn("__w", F.when(ends, F.filter("__w", lambda w: w != "")).otherwise(F.col("__w")))


def bare(word: Column) -> Column:
    return F.lower(F.btrim(word, F.lit(".!?")))


def template(ws: Column, cores: Column) -> Column:
    """The words as numbers: a placeholder's code, or the word's hash. cores: the words without final marks."""

    def code(core: Column, i: Column) -> Column:
        low = F.lower(core)
        inside = (i > 0) & ~F.right(F.get(ws, i - 1), F.lit(1)).isin(".", "!", "?")
        plain = F.when((core >= "0") & (core < ":"), F.lit(NUMBER).cast("bigint")).when(core.isin(*UNITS), F.lit(UNIT).cast("bigint")).otherwise(F.xxhash64(core))
        title = F.when(inside & core.rlike(r"^\p{Lu}\p{Ll}+$"), F.lit(NAME).cast("bigint"))
        big = F.when((core >= "0") & (core < ":"), F.lit(NUMBER).cast("bigint")).otherwise(F.coalesce(title, F.when(low.isin(*UNITS), F.lit(UNIT).cast("bigint")).otherwise(F.xxhash64(low))))
        return F.when(core == low, plain).otherwise(big)

    return F.transform(cores, code)


def cores_of(ws: Column) -> Column:
    return F.transform(ws, lambda w: F.btrim(w, F.lit(".!?")))


def with_windows(df: DataFrame, codes: str, n: int, out: str) -> DataFrame:
    """Adds the hash of each n codes in a row; no window if there are fewer. Hashes of 2, 4, ... codes are
    made from neighbours of half the length, each list once, in a projection of its own."""
    join = lambda a, b: F.zip_with(a, b, lambda x, y: F.xxhash64(x, y))
    at, length, held = codes, 1, []
    while length <= n:
        if n & length:
            held.append((length, at))
        if length * 2 <= n:
            name = f"{out}_{length * 2}"
            df = df.withColumn(name, join(F.col(at), F.slice(at, length + 1, F.greatest(F.size(at) - length, F.lit(0)))))
            at = name
        length *= 2
    count, whole, offset = F.greatest(F.size(codes) - (n - 1), F.lit(0)), None, 0
    for length, name in reversed(held):
        part = F.slice(name, offset + 1, count)
        whole = part if whole is None else join(whole, part)
        offset += length
    return df.withColumn(out, whole)


def item_windows(benchmark: DataFrame, window: int, literals: int, id_col: str, text_col: str) -> DataFrame:
    """__item, __n (windows of the item), __len, __at, __key, __codes, __said, __exact: each window by its words
    (exact) and, if enough of them are plain, by its template."""
    b = words(benchmark, F.col(id_col).alias("__item"), F.col(text_col)).where(F.size("__w") > 0).distinct()
    b = b.withColumn("__k", cores_of(F.col("__w"))).withColumn("__c", template(F.col("__w"), F.col("__k")))
    b = cut(b.withColumns({"__x": F.transform("__k", lambda w: F.xxhash64(F.lower(w))), "__len": F.least(F.size("__w"), F.lit(window))}), "items")
    out = None
    for n in sorted(r[0] for r in b.select("__len").distinct().collect()) or [window]:
        some = with_windows(with_windows(b.where(F.col("__len") == n), "__c", n, "__by_code"), "__x", n, "__by_word")
        some = some.withColumn("__n", F.size("__by_code")).select("__item", "__n", "__len", "__w", "__c", F.posexplode(F.arrays_zip("__by_code", "__by_word")).alias("__at", "__keys"))
        codes, said = F.slice("__c", F.col("__at") + 1, n), F.transform(F.slice("__w", F.col("__at") + 1, n), bare)
        exact = F.size(F.filter(codes, lambda c: ~c.between(NUMBER, UNIT))) < min(literals, n)
        keys = F.filter(F.array(F.struct(F.lit(True).alias("exact"), F.col("__keys.__by_word").alias("key")), F.struct(exact.alias("exact"), F.col("__keys.__by_code").alias("key"))), lambda k, i: (i == 0) | ~k.exact)
        some = some.select("__item", "__n", "__len", "__at", codes.alias("__codes"), said.alias("__said"), F.inline(keys).alias("__exact", "__key"))
        out = some if out is None else out.unionByName(some)
    return out


def clashing(slots: Column) -> Column:
    """The item positions of names that do not go to the value to which most of the name's positions go. slots: distinct structs of code, a, b and position."""
    names = F.filter(slots, lambda s: s.c == NAME)
    pairs = F.array_distinct(F.transform(names, lambda s: F.struct(s.a, s.b)))
    alike = F.size(pairs) == F.size(F.array_distinct(F.transform(names, lambda s: s.a)))
    minor = F.filter(names, lambda s: 2 * F.size(F.filter(names, lambda o: (o.a == s.a) & (o.b == s.b))) <= F.size(F.filter(names, lambda o: o.a == s.a)))
    return F.when(alike, F.array().cast("array<int>")).otherwise(F.transform(minor, lambda s: s.p))


def leaks(docs: DataFrame, benchmark: DataFrame, window: int = 8, literals: int = 4, cover: float = 0.5, run_words: int = 21, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", part_rows: int = 200_000, broadcast_keys: int = 2_000_000) -> DataFrame:
    """One row per document and item that leaks into it: doc_id, item_id, windows, coverage, changed_slots, kind."""
    run = max(1, run_words - window + 1)
    items = cut(item_windows(benchmark, window, literals, item_col, item_text_col), "windows")
    kinds = [(r["__len"], r["__exact"], r["rows"]) for r in items.groupBy("__len", "__exact").agg(F.count(F.lit(1)).alias("rows")).collect()]
    rows = words(docs, F.col(id_col).alias("__doc"), F.col(text_col)).withColumn("__k", cores_of(F.col("__w")))
    hits = None
    for n, exact, size in sorted(kinds) or [(window, False, 0)]:
        codes = F.transform("__k", lambda w: F.xxhash64(F.lower(w))) if exact else template(F.col("__w"), F.col("__k"))
        # The outer form: for the plain one the optimizer would compute all windows once more to drop empty lists.
        d = with_windows(rows.select("__doc", codes.alias("__c")), "__c", n, "__win").select("__doc", F.posexplode_outer("__win").alias("__pos", "__dkey"))
        side = items.where((F.col("__len") == n) & (F.col("__exact") == exact)).select("__key", "__item", "__n", "__at")
        if size > part_rows:
            d = d.join(small_side(cut(side.select(F.col("__key").alias("__dkey")).distinct(), "keys"), broadcast_keys), "__dkey", "left_semi")
            d = cut(d, "met")
        found = d.join(F.broadcast(side) if size <= part_rows else side, F.col("__dkey") == F.col("__key"))
        found = found.select("__doc", "__item", "__n", "__at", (F.col("__pos") - F.col("__at")).alias("__shift"))
        hits = found if hits is None else hits.unionByName(found)
    # Only pairs that may reach the cover or a run are confirmed word by word, in the texts of those documents.
    hits = cut(hits.distinct(), "hits")
    likely = hits.groupBy("__doc", "__item", "__n").agg(F.count_distinct("__at").alias("__ats")).where(F.col("__ats") / F.col("__n") >= cover)
    runs = hits.groupBy("__doc", "__item", "__shift").agg(F.count_distinct("__at").alias("__ats")).where(F.col("__ats") >= run)
    likely = cut(likely.select("__doc", "__item").unionByName(runs.select("__doc", "__item")).distinct(), "likely")
    there = docs.select(F.col(id_col).alias("__doc"), F.col(text_col).alias("__text")).join(small_side(likely.select("__doc").distinct()), "__doc", "left_semi")
    there = words(there, F.col("__doc"), F.col("__text"))
    hits = hits.join(small_side(likely), ["__doc", "__item"], "left_semi").join(there, "__doc")
    hits = hits.join(small_side(items.where("__exact").select("__item", "__at", "__len", "__codes", "__said")), ["__item", "__at"])
    hits = hits.withColumn("__there", F.transform(F.slice("__w", F.col("__shift") + F.col("__at") + 1, F.col("__len")), bare)).drop("__w")
    same_word = F.zip_with(F.zip_with("__said", "__there", lambda a, b: F.struct(a.alias("a"), b.alias("b"))), "__codes", lambda w, c: c.between(NUMBER, UNIT) | (w.a == w.b))
    hits = hits.where(F.forall(same_word, lambda ok: F.coalesce(ok, F.lit(False))))
    pairs = F.zip_with(F.zip_with("__said", "__there", lambda a, b: F.struct(a.alias("a"), b.alias("b"))), "__codes", lambda w, c: F.struct(c.alias("c"), w.a.alias("a"), w.b.alias("b")))
    slots = F.filter(F.transform(pairs, lambda s, i: s.withField("p", i + F.col("__at"))), lambda s: s.c.between(NUMBER, UNIT))
    along = hits.withColumn("__slots", slots).groupBy("__doc", "__item", "__n", "__len", "__shift").agg(F.collect_set("__at").alias("__ats"), F.collect_set(F.when(F.size(F.filter("__slots", lambda s: s.a != s.b)) == 0, F.col("__at"))).alias("__same"), F.array_distinct(F.flatten(F.collect_set("__slots"))).alias("__slots"))
    along = along.withColumn("__clash", clashing(F.col("__slots")))
    along = along.withColumn("__held", F.filter("__ats", lambda at: ~F.exists("__clash", lambda p: p.between(at, at + F.col("__len") - 1))))
    # Windows in a row are n sorted places of which the last is n - 1 after the first.
    in_row = F.array_sort(F.array_union("__held", "__same"))
    along = along.withColumn("__row", in_row).withColumn("__run", F.exists(F.transform("__row", lambda at, i: F.coalesce(F.get("__row", i + (run - 1)) == at + (run - 1), F.lit(False))), lambda ok: ok)).where((F.size("__held") > 0) | F.col("__run"))
    changed = F.size(F.array_distinct(F.transform(F.filter("__slots", lambda s: s.a != s.b), lambda s: s.dropFields("p"))))
    whole = along.withColumn("__changed", changed).groupBy("__doc", "__item", "__n").agg(F.size(F.array_distinct(F.flatten(F.collect_set("__held")))).alias("__hit"), F.min("__changed").alias("__changed"), F.max("__run").alias("__run"))
    share = F.col("__hit") / F.col("__n")
    return whole.where((share >= cover) | F.col("__run")).select(
        F.col("__doc").alias("doc_id"), F.col("__item").alias("item_id"), F.col("__hit").cast("bigint").alias("windows"), share.alias("coverage"),
        F.col("__changed").cast("bigint").alias("changed_slots"), F.when(F.col("__changed") == 0, "verbatim").otherwise("reparameterised").alias("kind"),
    )


def decontaminated(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", **options) -> DataFrame:
    """The documents into which no item leaks."""
    bad = cut(leaks(docs, benchmark, id_col=id_col, **options).select(F.col("doc_id").alias("__doc")).distinct(), "leaks")
    return unpacked(whole_rows(docs, __key=F.col(id_col)).join(small_side(bad), F.col("__key") == F.col("__doc"), "left_anti"), docs.columns)
