"""Benchmark decontamination: windows of the size of an item, compared by SimHash, then exactly.

1. Word shingles of all documents are hashed and met with those of the items. A window of an item's size can have the asked similarity only if enough of its shingles are among the item's, so windows at all places are counted over and those that reach the count are looked at. Similarity grows only where a shared shingle comes in, so the first of the most similar windows starts the text or ends with a shared shingle. A text shorter than the item is one window.
2. Each such window gets a 64-bit SimHash of its shingles. Fingerprints are cut into eight blocks; two that differ in at most `radius` bits agree in some block up to radius // 8 bits. Items are entered under all those neighbours of each block, windows look up their own blocks, so every pair within the radius meets; pairs beyond it are passed over.
3. The rest are compared exactly: the sum of the smaller over the sum of the larger weights of all shingles, a shingle's weight being the number of times it occurs.

Only DataFrame functions are used. The items are the small side; they are broadcast if their shingles are at most `small` rows.
"""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from livejoin.llm.common import table, written

BLOCKS = 8
SPACES = " \t\n\x0b\f\r"


def words_of(text: Column) -> Column:
    return F.split(F.btrim(F.lower(F.coalesce(text, F.lit(""))), F.lit(SPACES)), r"[ \t\n\x0B\f\r]+", -1)


def _shingle_hashes(df: DataFrame, width: int) -> DataFrame:
    """From the column words a column hashes, one for each shingle. Arrays are shifted and zipped, so the work is linear in the words."""
    df = df.withColumn("h1", F.transform("words", lambda w: F.xxhash64(w)))
    both = lambda a, b, k: F.zip_with(a, F.slice(b, F.lit(k + 1), F.greatest(F.size(b) - k, F.lit(0))), lambda x, y: F.xxhash64(x, y))
    if width > 1:
        df = df.withColumn("h2", both("h1", F.col("h1"), 1))
    if width > 3:
        df = df.withColumn("h4", both("h2", F.col("h2"), 2))
    if width in (3, 5):
        df = df.withColumn(f"h{width}", both(f"h{width - 1}", F.col("h1"), width - 1))
    return df.withColumn("hashes", F.slice(f"h{width}", F.lit(1), F.greatest(F.size("words") - (width - 1), F.lit(0)))).drop("h1", "h2", "h3", "h4", "h5")


def _shingles(words: str, width: Column) -> Column:
    return F.transform(F.sequence(F.lit(1), F.size(words) - width + 1), lambda i: F.array_join(F.slice(words, i, width), " "))


def _with_simhash(df: DataFrame, keys: list[str], shingles: str, per: int = 4) -> DataFrame:
    """(keys, fp): fingerprint by majority over the shingles. 64 / per sums of longs hold the 64 counts, per to a long: four for up to 65,535 shingles, one for more."""
    step = 64 // per
    mask = sum(1 << (step * lane) for lane in range(per))
    lanes = [F.sum(F.shiftrightunsigned("h", k).bitwiseAND(F.lit(mask).cast("long"))).alias(f"s{k}") for k in range(step)]
    counted = df.select(*keys, F.explode(shingles).alias("s")).select(*keys, F.xxhash64("s").alias("h")).groupBy(*keys).agg(F.count("*").alias("n"), *lanes)
    fp = F.lit(0).cast("long")
    for k in range(step):
        for lane in range(per):
            count = F.shiftrightunsigned(f"s{k}", step * lane).bitwiseAND(F.lit((1 << 16) - 1)) if per > 1 else F.col(f"s{k}")
            fp = fp.bitwiseOR(F.when(count * 2 > F.col("n"), F.shiftleft(F.lit(1).cast("long"), step * lane + k)).otherwise(F.lit(0).cast("long")))
    return counted.select(*keys, fp.alias("fp"))


def _blocks(fp: str) -> Column:
    return F.array(*[F.struct(F.lit(k).alias("block"), F.shiftrightunsigned(fp, 8 * k).bitwiseAND(F.lit(255)).cast("int").alias("value")) for k in range(BLOCKS)])


def _places(seeds: DataFrame, similarity: float) -> DataFrame:
    """(key, place) from shared shingles (key, probe, size, total, width, at, hash): windows in which enough shingles are the item's.

    The number of those bounds the weight in common from above, the number of distinct ones from below, so a window whose upper bound is under the best lower bound of the pair is passed over.
    """
    met = seeds.groupBy("key", "probe", "size", "total", "width").agg(F.sort_array(F.collect_set(F.struct("at", "hash"))).alias("met"))
    most = F.col("size") - F.col("width") + 1
    had = F.least("size", "total") - F.col("width") + 1
    met = met.withColumn("most", most).withColumn("had", had).withColumn("least", F.greatest(F.lit(1), F.ceil(F.lit(similarity / (1 + similarity)) * (most + had) - 1e-9).cast("int"))).where(F.size("met") >= F.col("least"))

    def window(k: Column) -> Column:
        """The window that ends with the k-th shared shingle."""
        start = F.greatest(F.element_at("met", k)["at"] - F.col("had") + 1, F.lit(0))
        first = F.greatest(k - F.col("had") + 1, F.lit(1))
        inside = F.filter(F.slice("met", first, k - first + 1), lambda x: x["at"] >= start)
        return F.struct(start.alias("start"), F.size(inside).alias("upper"), F.size(F.array_distinct(F.transform(inside, lambda x: x["hash"]))).alias("lower"))

    met = met.withColumn("windows", F.transform(F.sequence(F.col("least"), F.size("met")), window))
    # All shingles in the first window, which no shared shingle needs to end.
    start = F.filter("met", lambda x: x["at"] < F.col("had"))
    met = met.withColumn("windows", F.array_append("windows", F.struct(F.lit(0).alias("start"), F.size(start).alias("upper"), F.size(F.array_distinct(F.transform(start, lambda x: x["hash"]))).alias("lower"))))
    met = met.withColumn("best", F.greatest(F.array_max(F.transform("windows", lambda x: x["lower"])), F.col("least")))
    met = met.select("key", "size", F.least("size", "total").alias("length"), "width", F.explode(F.filter("windows", lambda x: x["upper"] >= F.col("best"))).alias("w"))
    return met.select("key", F.struct(F.col("w.start").alias("start"), "size", "length", "width").alias("place"))


def _hits(docs: DataFrame, items: DataFrame, id_col: str, text_col: str, item_col: str, item_text_col: str, width: int, similarity: float, radius: int, small: int) -> DataFrame:
    """(id, row, item, best<less, start, length>): of each row of docs, known by id and hash of the text, and each item the best window."""
    listed = items.select(F.col(item_col).alias("item"), words_of(F.col(item_text_col)).alias("words")).where(F.element_at("words", 1) != "").distinct()
    # Items are known by number: ids may be null or repeated.
    listed = written(listed.withColumn("size", F.size("words")).withColumn("width", F.least(F.col("size"), F.lit(width))).withColumn("probe", F.xxhash64("item", "words")), "items")
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), F.xxhash64(text_col).alias("row"))
    key = F.xxhash64("id", "row")  # Rows that collide here only look at each other's windows too.
    seeds = None
    longest = 0
    for w, n in [(x[0], x[1]) for x in listed.groupBy("width").agg(F.max("size")).collect()]:  # at most `width` rows
        longest = max(longest, n)
        own = _shingle_hashes(listed.where(F.col("width") == w), w)
        own = own.select("probe", "size", F.explode("hashes").alias("hash")).distinct()
        if own.limit(small + 1).count() <= small:
            own = F.broadcast(own)
        met = _shingle_hashes(rows.select(key.alias("key"), words_of(F.col("text")).alias("words")), w).select("key", F.size("words").alias("total"), F.posexplode_outer("hashes").alias("at", "hash")).join(own, "hash")
        met = met.select("key", "probe", F.col("size").cast("int").alias("size"), "total", F.lit(w).alias("width"), "at", "hash")
        seeds = met if seeds is None else seeds.union(met)
    if seeds is None:
        best = F.struct(F.lit(0.0).alias("less"), F.lit(0).alias("start"), F.lit(0).alias("length"))
        return rows.crossJoin(items.select(F.col(item_col).alias("item")).limit(1)).limit(0).select("id", "row", "item", best.alias("best"))
    per = 4 if longest < 1 << 16 else 1
    places = written(_places(seeds, similarity).distinct(), "places")
    if places.limit(small // 8 + 1).count() <= small // 8:  # a place is five numbers
        places = F.broadcast(places)
    windows = (
        rows.withColumn("key", key)
        .join(places, "key")
        .select("id", "row", words_of(F.col("text")).alias("words"), "place")
        .where(F.col("place.start") + F.col("place.length") <= F.size("words"))
        .select("id", "row", "place.*", F.slice("words", F.col("place.start") + 1, F.col("place.length")).alias("words"))
        .select("id", "row", "start", "size", "length", _shingles("words", F.col("width")).alias("shingles"))
        .distinct()
    )
    # The same passage in many documents is one window: it is fingerprinted and compared once.
    windows = written(windows.withColumn("window", F.xxhash64("size", "shingles")), "windows")
    unlike = windows.groupBy("window", "size", "shingles").agg(F.lit(1).alias("one")).drop("one")
    prints = _with_simhash(unlike, ["window", "size"], "shingles", per)
    probes = _with_simhash(listed.select("probe", "size", _shingles("words", F.col("width")).alias("shingles")), ["probe", "size"], "shingles", per)
    flips = [sum(1 << b for b in c) for d in range(radius // BLOCKS + 1) for c in combinations(range(8), d)]
    entered = probes.select("probe", "size", F.col("fp").alias("item_fp"), F.explode(_blocks("fp")).alias("b")).select("probe", "size", "item_fp", "b.block", F.explode(F.array(*[F.col("b.value").bitwiseXOR(F.lit(x)) for x in flips])).alias("value"))
    looked = prints.select("window", "size", "fp", F.explode(_blocks("fp")).alias("b")).select("window", "size", "fp", "b.block", "b.value")
    pairs = looked.join(entered, ["size", "block", "value"]).where(F.bit_count(F.col("fp").bitwiseXOR(F.col("item_fp"))) <= radius).select("window", "size", "probe").distinct()
    texts = listed.select("probe", "size", _shingles("words", F.col("width")).alias("item_shingles"))
    occurs = lambda array, s: F.size(F.filter(array, lambda x: x == s))
    common = F.aggregate(F.array_distinct("item_shingles"), F.lit(0), lambda total, s: total + F.least(occurs("shingles", s), occurs("item_shingles", s)))
    compared = pairs.join(unlike, ["window", "size"]).join(texts, ["probe", "size"]).select("window", "size", "shingles", "probe", common.alias("common"), (F.size("shingles") + F.size("item_shingles")).alias("both"))
    compared = compared.select("window", "size", "shingles", "probe", (F.col("common") / (F.col("both") - F.col("common"))).alias("similarity")).where(F.col("similarity") >= similarity)
    found = windows.join(compared, ["window", "size", "shingles"]).groupBy("id", "row", "probe").agg(F.min(F.struct((-F.col("similarity")).alias("less"), "start", "length")).alias("best"))
    return found.join(listed.select("probe", "item"), "probe").select("id", "row", "item", "best")


def contaminated(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", width: int = 5, similarity: float = 0.8, radius: int = 23, small: int = 2_000_000) -> DataFrame:
    """(id, item, start, n_words, similarity): for each document and item the most similar window of the item's number of words (the whole text if it has fewer), the first of equals, if at least `similarity`.

    Letters are folded, words part at spaces, tabs and line ends; an item of fewer than `width` words is one shingle. Items without words (null or empty) match nothing, null texts hold nothing. Rows with equal ids count as one document, and items with equal ids as one item; a null id is an id of its own. Empty tables give an empty result; other columns are not read. small: shingles of items, and eight times the places found, up to which they are broadcast; above it both are joined by shuffle.
    """
    found = _hits(docs, items, id_col, text_col, item_col, item_text_col, width, similarity, radius, small).groupBy("id", "item").agg(F.min("best").alias("best"))
    return found.select("id", "item", F.col("best.start").alias("start"), F.col("best.length").alias("n_words"), (-F.col("best.less")).alias("similarity"))


def without_contaminated(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", width: int = 5, similarity: float = 0.8, radius: int = 23, small: int = 2_000_000) -> DataFrame:
    """The rows of docs that hold no item, as `contaminated` finds them; each row by its own text, whatever its id."""
    found = _hits(docs, items, id_col, text_col, item_col, item_text_col, width, similarity, radius, small).select("id", "row").distinct()
    row = "__row_of_contaminated"
    keyed = docs.withColumn(row, F.xxhash64(text_col))
    return keyed.join(found, keyed[id_col].eqNullSafe(found["id"]) & (keyed[row] == found["row"]), "left_anti").select(*docs.columns)


def op8_benchmark_decontamination(spark, sf_dir: str) -> DataFrame:
    found = contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.select(F.col("id").alias("doc_id"), F.col("item").alias("item_id"), F.col("start").cast("long").alias("word_start"), F.col("n_words").cast("long").alias("n_words"), "similarity")


_WORDS = "SELECT {key}, generate_subscripts(w, 1) - 1 AS pos, unnest(w) AS word FROM (SELECT {key}, string_split_regex(trim(lower(text), ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), '[ \\t\\n\\x0B\\f\\r]+') AS w FROM {name})"
_SHINGLES = "SELECT {key}, pos, word || ' ' || lead(word, 1) OVER v || ' ' || lead(word, 2) OVER v || ' ' || lead(word, 3) OVER v || ' ' || lead(word, 4) OVER v AS s, count(*) OVER (PARTITION BY {key}) AS n FROM {words} WINDOW v AS (PARTITION BY {key} ORDER BY pos)"
#: Without fingerprints: all windows, at all places, that share a shingle with the item. Items have five words or more here.
ORACLE = f"""
WITH dw AS ({_WORDS.format(key="doc_id", name="documents")}), iw AS ({_WORDS.format(key="item_id", name="benchmark")}),
d AS (SELECT * FROM ({_SHINGLES.format(key="doc_id", words="dw")}) WHERE s IS NOT NULL),
i AS (SELECT * FROM ({_SHINGLES.format(key="item_id", words="iw")}) WHERE s IS NOT NULL),
ic AS (SELECT item_id, s, any_value(n) AS size, count(*) AS c FROM i GROUP BY item_id, s),
shared AS (SELECT doc_id, item_id, pos, s, c, size, least(size, n) AS length, n FROM d JOIN ic USING (s)),
inside AS (SELECT *, unnest(generate_series(greatest(0, pos - (length - 5)), least(pos, n - length))) AS start FROM shared),
met AS (SELECT doc_id, item_id, size, length, start, s, least(count(*), any_value(c)) AS common FROM inside GROUP BY doc_id, item_id, size, length, start, s),
sim AS (SELECT doc_id, item_id, size, length, start, CAST(sum(common) AS BIGINT) AS common FROM met GROUP BY ALL),
f AS (SELECT *, CAST(common AS DOUBLE) / (size - 4 + length - 4 - common) AS similarity FROM sim)
SELECT doc_id, item_id, start AS word_start, length AS n_words, similarity FROM f WHERE similarity >= 0.8
QUALIFY row_number() OVER (PARTITION BY doc_id, item_id ORDER BY similarity DESC, start) = 1
"""
