"""URL verdicts: rules on host and path, else logistic regression on hashed character n-grams.

The features of a URL are the presence of hashed n-grams of its host and of its path, each marked with its
part. The regression is trained natively, by gradient descent in the dual: the weight vector is a sum of
training rows, so one step changes one number for each row, given the table of their dot products. The steps
are one `aggregate` over an array, in a single row, and the weights one small aggregation after it. Scoring is
a sum of weights looked up by hash. No Python runs on the data.

Defined cases: a null URL or one without "://" has an empty host and path, no rule, and the verdict of the
bias alone; user information and ports are part of the host as written; rules with one length go by their
order in the list; a URL of any length is read whole; repeated rows are judged alike; an empty table gives no row; extra
columns are ignored, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from hopgraph.session import stage

# The rules of the production query, as (verdict, host, path).
RULES = (("block", "net", "/"), ("allow", "example.net", "/en/"), ("block", "example.com", "/de/"), ("allow", "org", "/fr/"))

# The small labelled table, written from common knowledge of what such names look like; 1 blocks.
LABELLED = [
    ("www.luckycasino.com/bonus/slots", 1), ("online-casino-games.net/play", 1), ("casinoroyal.info/roulette/", 1), ("m.slots-and-jackpots.com/", 1),
    ("bestpokerroom.com/texas-holdem?ref=77", 1), ("poker-tournaments.biz/signup", 1), ("sportsbetting24.net/odds/today", 1), ("bets-on-horses.com/tips.html", 1),
    ("betnow.example.com/live", 1), ("cheapviagra.biz/buy", 1), ("discount-pills-online.com/order?aff=9", 1), ("canadian-pharmacy-meds.net/cheap/pills", 1),
    ("dietpills.info/lose-weight-fast", 1), ("www.replica-watches-store.com/cheap", 1), ("payday-loan-instant.com/apply", 1), ("quickloans-no-credit.net/", 1),
    ("getrichquick.biz/make-money-fast", 1), ("free-iphone-winner.com/claim?id=31", 1), ("you-won-a-prize.net/claim.php", 1), ("free-ringtones-download.com/free", 1),
    ("xxxvideos.example.net/free", 1), ("hot-adult-cams.com/live", 1), ("adultdating.biz/singles", 1), ("sexchat-free.com/join", 1), ("nude-webcams.net/1.html", 1),
    ("warez-and-cracks.org/keygen", 1), ("serials-crack.net/download.exe", 1), ("torrent-warez.info/full/iso", 1), ("adserver.trackclicks.com/banner?x=1", 1),
    ("ads.popunder.net/click?z=5", 1), ("tracker.adsyndicate.com/pixel.gif", 1), ("clickbank-spam.com/offer", 1), ("buy-backlinks-seo.com/linkfarm/", 1),
    ("spammy-links.biz/link/farm/9", 1), ("phishing-login-verify.com/account/update.php", 1), ("secure-bank-verify.biz/login.php", 1),
    ("www.citylibrary.org/catalogue/search", 0), ("library.stateuniversity.edu/opening-hours", 0), ("www.naturalhistorymuseum.org/exhibitions", 0), ("museum-of-science.org/visit", 0),
    ("www.weatherservice.gov/forecast/today", 0), ("weather.example.com/en/radar.html", 0), ("news.dailyherald.com/2019/05/politics", 0), ("www.localnewspaper.net/sports/results", 0),
    ("worldnewstoday.org/article/4711", 0), ("en.encyclopedia.org/wiki/Botany", 0), ("wiki.gardeners.net/page/roses", 0), ("www.cookingrecipes.com/soup/leek", 0),
    ("bakery-and-bread.com/recipes?page=2", 0), ("forum.woodworking.org/thread/88", 0), ("hospital.example.org/departments/surgery", 0), ("www.cityhospital.org/patients", 0),
    ("publichealth.gov/vaccination", 0), ("www.primaryschool.edu/calendar", 0), ("math.university.edu/courses/algebra", 0), ("physics-department.edu/research/papers.html", 0),
    ("openstreetmaps.org/map/berlin", 0), ("www.trainstation.net/timetable", 0), ("citycouncil.gov/minutes/2020", 0), ("parliament.example.net/debates/en", 0),
    ("docs.programming-language.org/tutorial", 0), ("www.opensourceproject.org/download", 0), ("blog.softwareengineer.net/2021/03/testing", 0), ("gardening.example.com/en/tomatoes", 0),
    ("birdwatching-club.org/sightings", 0), ("www.mountainhiking.net/routes?len=12", 0), ("orchestra.org/concerts/season", 0), ("theatre-in-the-park.com/tickets", 0),
    ("bookreviews.net/fiction/1999", 0), ("www.historysociety.org/archive/letters", 0), ("astronomy.example.org/fr/planetes", 0), ("poetry-foundation.org/poems/52", 0),
]


def host_of(url: Column) -> Column:
    """What follows the first "://" up to "/", "?", "#" or the end; A-Z in lower case."""
    after = F.when(F.contains(url, F.lit("://")), F.substr(url, F.locate("://", url) + 3)).otherwise(F.lit(""))
    return F.translate(F.regexp_extract(F.coalesce(after, F.lit("")), r"(?s)^([^/?#]*)", 1), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def path_of(url: Column) -> Column:
    """What follows the host up to "?", "#" or the end."""
    after = F.when(F.contains(url, F.lit("://")), F.substr(url, F.locate("://", url) + 3)).otherwise(F.lit(""))
    return F.regexp_extract(F.coalesce(after, F.lit("")), r"(?s)^[^/?#]*([^?#]*)", 1)


def rule_of(host: Column, path: Column, rules: tuple[tuple[str, str, str], ...] = RULES) -> tuple[Column, Column]:
    """(rule, verdict) of the longest rule that fits, else nulls; the rules are few, as a setting is."""
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for says, name, start in sorted(rules, key=lambda r: len(r[1] + r[2])):  # the longest is asked first
        fits = ((host == name) | F.endswith(host, F.lit("." + name))) & F.startswith(path, F.lit(start))
        rule, verdict = F.when(fits, name + start).otherwise(rule), F.when(fits, says).otherwise(verdict)
    return rule, verdict


def buckets(host: Column, path: Column, size: int, lengths: tuple[int, ...] = (3, 4)) -> Column:
    """The distinct hashed n-grams of both parts; ends are marked, digits are alike."""
    def part(tag: str, shown: Column, n: int) -> Column:
        starts = F.sequence(F.lit(1), F.greatest(F.char_length(shown) - (n - 1), F.lit(1)))
        grams = F.filter(F.transform(starts, lambda k: F.substr(shown, k, F.lit(n))), lambda g: F.char_length(g) == n)
        return F.transform(grams, lambda g: F.pmod(F.xxhash64(F.lit(tag), g), F.lit(size)).cast("int"))

    marked = {tag: F.concat(F.lit("^"), F.regexp_replace(x, "[0-9]", "0"), F.lit("$")) for tag, x in (("h", host), ("p", path))}
    return F.array_distinct(F.concat(*(part(tag, shown, n) for tag, shown in marked.items() for n in lengths)))


def train(spark: SparkSession, labelled: list[tuple[str, int]] = LABELLED, size: int = 4096, steps: int = 120, rate: float = 0.5, decay: float = 0.02) -> list[float]:
    """The weights of `size` buckets, then the bias. An empty table gives zeros."""
    if not labelled:
        return [0.0] * (size + 1)
    quoted = lambda u: u.replace("\\", "\\\\").replace("'", "\\'")
    values = ", ".join(f"({k}, 'http://{quoted(u)}', {float(y)}D)" for k, (u, y) in enumerate(labelled))
    table = spark.sql(f"SELECT * FROM VALUES {values} AS t(k, url, y)")
    rows = table.select("k", "y", buckets(host_of(F.col("url")), path_of(F.col("url")), size).alias("x"))
    packed = rows.agg(F.array_sort(F.collect_list(F.struct("k", "y", "x"))).alias("rows"))  # as many as the labelled table
    dot = F.transform("rows", lambda a: F.transform(F.col("rows"), lambda b: F.size(F.array_intersect(a["x"], b["x"])) / F.sqrt(F.size(a["x"]).cast("double") * F.size(b["x"])) + F.lit(1.0)))
    m = len(labelled)

    def step(alpha: Column, _t: Column) -> Column:
        def change(row: Column, i: Column) -> Column:
            margin = F.aggregate(F.zip_with(row, alpha, lambda k, a: k * a), F.lit(0.0), lambda s, v: s + v)
            error = F.col("rows")[i]["y"] - 1 / (1 + F.exp(-margin))
            return alpha[i] + F.lit(rate) * (error / F.lit(m / 8) - F.lit(decay) * alpha[i])

        return F.transform(F.col("dots"), change)

    start = F.array_repeat(F.lit(0.0), m)
    solved = stage(packed.withColumn("dots", dot), "url-dots").select("rows", F.aggregate(F.sequence(F.lit(1), F.lit(steps)), start, step).alias("alpha"))
    each = solved.select(F.posexplode("alpha").alias("i", "alpha"), "rows").select("alpha", F.element_at("rows", F.col("i") + 1)["x"].alias("x"))
    spread = each.select(F.explode("x").alias("bucket"), (F.col("alpha") / F.sqrt(F.size("x").cast("double"))).alias("w"))
    weights = [0.0] * (size + 1)
    for r in spread.groupBy("bucket").agg(F.sum("w").alias("w")).union(each.select(F.lit(size), "alpha").groupBy().agg(F.lit(size), F.sum("alpha"))).collect():
        weights[r[0]] = round(r[1], 9)  # no more rows than buckets
    return weights


def judge(pages: DataFrame, keep: list[Column], url: str = "url", rules: tuple[tuple[str, str, str], ...] = RULES, weights: list[float] | None = None, threshold: float = 0.5) -> DataFrame:
    """`keep`, host, path, rule, score (probability of a blocked URL) and verdict of every row."""
    weights = weights or train(pages.sparkSession)
    size = len(weights) - 1
    parts = pages.select(*keep, host_of(F.col(url)).alias("host"), path_of(F.col(url)).alias("path"))
    found = parts.withColumn("__x", buckets(F.col("host"), F.col("path"), size))
    table = F.from_json(F.lit("[" + ",".join(map(repr, weights[:-1])) + "]"), "array<double>")
    total = F.aggregate(F.array_sort("__x"), F.lit(0.0), lambda s, b: s + F.element_at(table, b + 1))
    margin = total / F.sqrt(F.greatest(F.size("__x"), F.lit(1)).cast("double")) + F.lit(weights[-1])
    rule, verdict = rule_of(F.col("host"), F.col("path"), rules)
    scored = found.withColumn("rule", rule).withColumn("__verdict", verdict).withColumn("score", F.round(1 / (1 + F.exp(-margin)), 9))
    return scored.withColumn("verdict", F.coalesce("__verdict", F.when(F.col("score") >= threshold, "block").otherwise("allow"))).drop("__x", "__verdict")


def op7_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """page_id, host, path, rule, score, verdict of every page."""
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet")
    return judge(pages, [F.col("page_id").cast("long").alias("page_id")])
