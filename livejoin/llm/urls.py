"""URL filter: explicit rules, and for all other addresses the ratio of two character language models.

Each class (accepted, rejected) has a Markov model of variable order over the characters of the address's host and path: the chance of a character after the last four is smoothed with that after the last three, and so on down to a uniform chance. The score of an address is the difference of its two log-likelihoods divided by its length. Some labelled addresses are held out of the counts; the threshold is calibrated on their scores, at the point that lies equally many standard deviations from the mean of either class.

Characters are taken as they are (A-Z folded), and the tables of grams grow with the addresses; they are joined by shuffle, except for grams that make up a thousandth of all characters, of which there can't be more than a thousand. Log-likelihoods are kept as whole millionths, so sums don't depend on their order. Only DataFrame functions are used.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from livejoin.llm.common import table, written

#: Characters of the longest grams; what stands before the start; the chance of a character nothing is known of; weight of the shorter context in the smoothing.
ORDER, START, UNIFORM, WEIGHT = 5, "\x01", 1.0 / 256, 4.0
#: Grams that make up this part of all characters are hot. First hexadecimal digits of an address's MD5 that hold it out of the counts.
HOT, HELD_OUT = 1000, ("0", "1", "2")
RULES = (("com/en/", "block"), ("example.com/en/7", "allow"), ("net/de/", "allow"), ("example.net/de/8", "block"), ("org/es/", "block"))
#: Parts of host names that mark an address as rejected for training, where no rule says what it is.
REJECTED_WORDS = ("casino", "pills", "bets", "adult", "spam", "ads-track")
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_of(url: Column) -> Column:
    """After the first :// up to /, ?, # or the end, A-Z lower-cased; empty for null or without ://."""
    return F.coalesce(F.translate(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1), UPPER, LOWER), F.lit(""))


def path_of(url: Column) -> Column:
    """After the host up to ?, # or the end."""
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def rule_of(host: Column, path: Column, rules: tuple[tuple[str, str], ...]) -> tuple[Column, Column]:
    """The longest rule that fits, and its verdict; null where none does. A rule is a host, with its subdomains, and the start of a path."""
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for text, said in sorted(rules, key=lambda x: (len(x[0]), x[0])):
        name, _, rest = text.partition("/")
        fits = ((host == name) | host.endswith(f".{name}")) & path.startswith(f"/{rest}")
        rule, verdict = F.when(fits, text).otherwise(rule), F.when(fits, said).otherwise(verdict)
    return rule, verdict


def _with_grams(df: DataFrame, address: str) -> DataFrame:
    """For each character the gram that ends there. Arrays are shifted and zipped: looking back by index would take the address apart anew for each character."""
    shifted = lambda c, k, pad: F.slice(F.concat(F.array(*[F.lit(pad)] * k), c), F.lit(1), F.size(c))
    glued = lambda before, now: F.zip_with(before, now, lambda x, y: F.concat(x, y))
    df = df.withColumn("ones", F.filter(F.split(F.translate(F.col(address), UPPER, LOWER), "", -1), lambda c: c != ""))
    df = df.withColumn("twos", glued(shifted(F.col("ones"), 1, START), F.col("ones")))
    df = df.withColumn("fours", glued(shifted(F.col("twos"), 2, START * 2), F.col("twos")))
    return df.withColumn("grams", glued(shifted(F.col("ones"), 4, START), F.col("fours"))).drop("ones", "twos", "fours")


def model(grams: DataFrame) -> DataFrame:
    """From rows (gram, accepted, rejected) of counts: (gram, n, ratio long), how often a gram occurs and the millionths by which it speaks for accepted."""
    levels = {ORDER: grams.groupBy("gram").agg(F.sum("accepted").alias("a"), F.sum("rejected").alias("r"), F.count("*").alias("n"))}
    for k in range(ORDER - 1, 0, -1):
        levels[k] = levels[k + 1].groupBy(F.substring("gram", 2, k).alias("gram")).agg(F.sum("a").alias("a"), F.sum("r").alias("r"))
    chances = None
    for k in range(1, ORDER + 1):
        rows = levels[k].withColumn("context", F.substring("gram", 1, k - 1)).withColumn("suffix", F.substring("gram", 2, k - 1))
        contexts = rows.groupBy("context").agg(F.sum("a").alias("ca"), F.sum("r").alias("cr"))
        rows = rows.join(contexts, "context")
        if chances is None:
            rows = rows.withColumns({"pa": F.lit(UNIFORM), "pr": F.lit(UNIFORM)})
        else:
            rows = rows.join(chances.select(F.col("gram").alias("suffix"), "pa", "pr"), "suffix")
        chance = lambda c: (F.col(c).cast("double") + WEIGHT * F.col(f"p{c}")) / (F.col(f"c{c}").cast("double") + WEIGHT)
        chances = rows.withColumns({"pa": chance("a"), "pr": chance("r")})
    return chances.select("gram", "n", F.round((F.ln("pa") - F.ln("pr")) * 1e6).cast("long").alias("ratio"))


def url_filter(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", rules: tuple[tuple[str, str], ...] = RULES, accepted: Column | None = None) -> DataFrame:
    """One row per row of pages: (id, url, host, path, rule, verdict, score): verdict is the rule's, else allow where score reaches the calibrated threshold, else block.

    accepted: a boolean expression over host and path that labels addresses for training (null: unlabelled); by default the verdict of the rule that fits, and where none does, addresses without a word of REJECTED_WORDS in the host are taken as accepted. Counts are taken over all labelled addresses that aren't held out (by their hash, so equal addresses are together); where a class has none held out, the threshold is taken from all. If either class has no address at all, all are allowed that no rule blocks. An empty address (a null url or one without ://) is allowed. Repeated rows and null ids are kept; an empty table gives an empty result; other columns are not read.
    """
    rule, verdict = rule_of(F.col("host"), F.col("path"), rules)
    if accepted is None:
        accepted = F.coalesce(verdict == "allow", ~F.col("host").rlike("|".join(REJECTED_WORDS)))
    # Repeated rows are one group each, so a url that fills a third of the table is scored once. Below, only the key goes along with the grams, for urls may be long.
    key = F.unhex(F.md5(F.to_json(F.struct(F.col(id_col).alias("id"), F.col(url_col).alias("url")))))
    groups = pages.groupBy(key.alias("key")).agg(F.first(id_col).alias("id"), F.first(url_col).alias("url"), F.count("*").alias("copies"))
    groups = groups.withColumns({"host": host_of(F.col("url")), "path": path_of(F.col("url"))}).withColumn("accepted", accepted)
    groups = written(groups.withColumn("held", F.substring(F.md5(F.translate(F.concat("host", "path"), UPPER, LOWER)), 1, 1).isin(*HELD_OUT)), "addresses")
    grams = _with_grams(groups.withColumn("address", F.concat("host", "path")), "address").select("key", "accepted", "held", "copies", F.explode_outer("grams").alias("gram")).where("gram IS NOT NULL")
    said = lambda which: F.when(which & ~F.col("held"), F.col("copies")).otherwise(0)
    ratios = written(model(grams.select("gram", said(F.col("accepted")).alias("accepted"), said(~F.col("accepted")).alias("rejected"))), "ratios")
    total = ratios.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    hot = F.col("n") * HOT >= total
    placed = grams.select("key", "gram").join(F.broadcast(ratios.where(hot).select("gram", "ratio")), "gram", "left")
    rare = placed.where("ratio IS NULL").select("key", "gram").join(ratios.where(~hot).select("gram", "ratio"), "gram")
    totals = placed.where("ratio IS NOT NULL").select("key", "ratio").union(rare.select("key", "ratio")).groupBy("key").agg(F.round(F.sum("ratio").cast("double") / F.count("*")).cast("long").alias("score"))
    scored = written(groups.join(totals, "key", "left"), "scores")
    moments = lambda which: [F.sum(F.when(which, x)) for x in (F.col("copies"), F.col("copies") * F.col("score"), F.col("copies").cast("decimal(38,0)") * F.col("score") * F.col("score"))]
    known = F.col("score").isNotNull()
    classes = {"a": F.col("accepted") & known, "r": ~F.col("accepted") & known}
    names, sums = ("n", "s", "q"), []
    for c, which in classes.items():
        for where, test in (("h", which & F.col("held")), ("t", which)):
            sums += [x.cast("double").alias(f"{n}{c}{where}") for x, n in zip(moments(test), names, strict=True)]
    sums = scored.agg(*sums)
    enough = F.col("nah").isNotNull() & F.col("nrh").isNotNull()
    sums = sums.select(*[F.when(enough, F.col(f"{n}{c}h")).otherwise(F.col(f"{n}{c}t")).alias(f"{n}{c}") for n in names for c in classes])
    mean = lambda c: F.col(f"s{c}") / F.col(f"n{c}")
    deviation = lambda c: F.sqrt(F.greatest(F.col(f"q{c}") / F.col(f"n{c}") - mean(c) * mean(c), F.lit(0.0))) + 1.0
    threshold = sums.select(((mean("a") * deviation("r") + mean("r") * deviation("a")) / (deviation("a") + deviation("r"))).alias("threshold")).first()[0]
    judged = scored.withColumn("rule", rule).withColumn("by_rule", verdict)
    said = F.coalesce("by_rule", F.when(F.col("score") < F.lit(threshold).cast("double"), "block").otherwise("allow"))
    return judged.select("id", "url", "host", "path", "rule", said.alias("verdict"), "score", F.explode(F.array_repeat(F.lit(0), F.col("copies").cast("int"))).alias("copy")).drop("copy")


def op1_url_language_model(spark, sf_dir: str) -> DataFrame:
    return url_filter(table(spark, sf_dir, "pages")).select(F.col("id").alias("page_id"), "host", "path", "rule", "verdict")


def _sql() -> str:
    name = "string_split(r, '/')[1]"
    rules = ", ".join(f"('{r}', '{v}')" for r, v in RULES)
    before = " || ".join(f"coalesce(lag(c, {k}) OVER w, chr(1))" for k in range(ORDER - 1, 0, -1))
    levels = [f"l{ORDER} AS (SELECT g, sum(CASE WHEN ok AND NOT held THEN copies ELSE 0 END) AS a, sum(CASE WHEN NOT ok AND NOT held THEN copies ELSE 0 END) AS r FROM gr GROUP BY g)"]
    levels += [f"l{k} AS (SELECT substr(g, 2) AS g, sum(a) AS a, sum(r) AS r FROM l{k + 1} GROUP BY substr(g, 2))" for k in range(ORDER - 1, 0, -1)]
    for k in range(1, ORDER + 1):
        pa, pr = ("p.pa", "p.pr") if k > 1 else (f"cast({UNIFORM} AS double)",) * 2
        chance = lambda c, p, k=k: f"(cast(x.{c} AS double) + {WEIGHT} * {p}) / (cast(sum(x.{c}) OVER (PARTITION BY left(x.g, {k - 1})) AS double) + {WEIGHT})"
        levels.append(f"p{k} AS (SELECT x.g, {chance('a', pa)} AS pa, {chance('r', pr)} AS pr FROM l{k} x{f' JOIN p{k - 1} p ON p.g = substr(x.g, 2)' if k > 1 else ''})")
    return f"""
WITH rules(r, said) AS (VALUES {rules}),
u AS (SELECT page_id, url, count(*) AS copies,
        coalesce(translate(regexp_extract(url, '^.*?://([^/?#]*)', 1, 's'), '{UPPER}', '{LOWER}'), '') AS host,
        coalesce(regexp_extract(url, '^.*?://[^/?#]*([^?#]*)', 1, 's'), '') AS path
      FROM pages GROUP BY page_id, url),
n AS (SELECT *, row_number() OVER () AS rid, translate(host || path, '{UPPER}', '{LOWER}') AS s FROM u),
best AS (SELECT rid, arg_max(r, length(r)) AS rule, arg_max(said, length(r)) AS by_rule FROM n, rules
      WHERE (host = {name} OR ends_with(host, '.' || {name})) AND starts_with(path, substr(r, length({name}) + 1)) GROUP BY rid),
k AS (SELECT n.*, rule, by_rule, coalesce(by_rule = 'allow', NOT regexp_matches(host, '{"|".join(REJECTED_WORDS)}')) AS ok, left(md5(s), 1) IN ('{"', '".join(HELD_OUT)}') AS held FROM n LEFT JOIN best USING (rid)),
ch AS (SELECT rid, copies, ok, held, i, substr(s, i, 1) AS c FROM (SELECT *, unnest(generate_series(1, length(s))) AS i FROM k)),
gr AS (SELECT rid, copies, ok, held, {before} || c AS g FROM ch WINDOW w AS (PARTITION BY rid ORDER BY i)),
{", ".join(levels)},
m AS (SELECT g, cast(round((ln(pa) - ln(pr)) * 1e6) AS bigint) AS ratio FROM p{ORDER}),
sc AS (SELECT rid, cast(round(cast(sum(ratio) AS double) / count(*)) AS bigint) AS score FROM gr JOIN m USING (g) GROUP BY rid),
j AS (SELECT k.*, score FROM k LEFT JOIN sc USING (rid)),
mo AS (SELECT ok, cast(sum(copies) AS double) AS n, cast(sum(copies * score) AS double) / cast(sum(copies) AS double) AS mean, cast(sum(cast(copies AS hugeint) * score * score) AS double) / cast(sum(copies) AS double) AS sq FROM j WHERE score IS NOT NULL AND held GROUP BY ok),
dv AS (SELECT ok, mean, sqrt(greatest(sq - mean * mean, 0.0)) + 1.0 AS d FROM mo),
th AS (SELECT (x.mean * y.d + y.mean * x.d) / (x.d + y.d) AS threshold FROM dv x JOIN dv y ON x.ok AND NOT y.ok)
SELECT page_id, host, path, rule, coalesce(by_rule, CASE WHEN score < (SELECT threshold FROM th) THEN 'block' ELSE 'allow' END) AS verdict
FROM (SELECT j.*, unnest(generate_series(1, copies)) AS copy FROM j) z
"""


ORACLE = _sql()
