"""URL filter: logistic regression on hashed character n-grams (native).

Host and path are cut into character n-grams that are hashed into a fixed number
of buckets.  A small labelled table of URLs trains the weights; both training
and scoring are SQL expressions.  Training works on the Gram matrix of the
labelled rows: one coefficient a labelled row is iterated by gradient descent,
and the bucket weights are their combination, so a step costs the square of the
number of labelled rows whatever the number of buckets.  Scoring is row-local
against a constant array of bucket weights.

The labelled table is made from word lists by :func:`labelled_urls`; every fourth
row is held out of training and only measures it (see tests).  The threshold is
that of the regression, one half.

Rules (host, path prefix, verdict) overrule the model; the longest one that fits
wins.

Defined cases: a null url or one without ``://`` has empty host and path and is
judged like any other; repeated rows are judged each; extra columns are ignored;
an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

BUCKETS = 2048
SIZES = (3, 4)
THRESHOLD = 0.5
STEPS = 120
RATE = 0.25
RIDGE = 0.001

#: Fixed values: (host, path prefix, verdict), given by the task.
RULES = [
    ("com", "/en/", "block"),
    ("example.com", "/en/7", "allow"),
    ("net", "/de/", "allow"),
    ("example.net", "/de/8", "block"),
    ("org", "/es/", "block"),
]

#: Words of hosts and paths that are to be blocked, and of others.
BLOCKED = "casino bets betting poker slots jackpot lottery pills meds viagra replica watches cheap loan payday cash adult xxx cams escort spam clickbait popup tracker adserver malware crack keygen warez torrent".split()
ALLOWED = "library news garden recipes guide history weather travel museum forum wiki school papers radio music cooking science health sports science books maps city nature energy family theatre village harbour kitchen".split()
#: Syllables of made-up words: most hosts hold no telling word, and those are not blocked.
SYLLABLES = "ba ren to li mer ka sun do vel pin gra se mon ti ral".split()
UNKNOWN = [SYLLABLES[n % 15] + SYLLABLES[(4 * n + 7) % 15] + SYLLABLES[(7 * n + 2) % 15][: n % 3] for n in range(30)]
#: Frames of hosts and paths, the same for both, so that only words tell.
FRAMES = ["http://www.{0}-{1}.example.info/{1}/7", "https://{0}.example.biz/en/{1}", "http://blog.{0}{1}.example.org/", "https://m.{1}.example.com/a/{0}?id=3"]


def labelled_urls() -> list[tuple[int, str]]:
    """(label, url): 1 is to be blocked; each word with the one three places on, in one of the frames in turn."""
    out = []
    for label, words in ((1, BLOCKED), (0, ALLOWED), (0, UNKNOWN)):
        for n, word in enumerate(words):
            for turn in (n, n + 1):
                out.append((label, FRAMES[turn % len(FRAMES)].format(word, words[(n + 3 * (turn - n + 1)) % len(words)])))
    return out


def parted(rows: list[tuple[int, str]]) -> tuple[list[tuple[int, str]], list[tuple[int, str]]]:
    """(training rows, held-out rows): every fourth row is held out."""
    return [r for i, r in enumerate(rows) if i % 4 != 3], [r for i, r in enumerate(rows) if i % 4 == 3]


HOST = r"(?s)^.*?://([^/?#]*)"
PATH = r"(?s)^.*?://[^/?#]*([^?#]*)"
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_of(url: Column) -> Column:
    return F.translate(F.coalesce(F.regexp_extract(url, HOST, 1), F.lit("")), _UPPER, _LOWER)


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, PATH, 1), F.lit(""))


def buckets(host: Column, path: Column) -> Column:
    """Distinct n-gram buckets of host and path, each part between end marks."""

    def grams(part: Column, mark: str) -> Column:
        framed = F.concat(F.lit("^"), part, F.lit("$"))

        def of_size(n: int) -> Column:
            starts = F.when(F.length(framed) >= n, F.sequence(F.lit(1), F.length(framed) - (n - 1))).otherwise(F.array().cast("array<int>"))
            return F.transform(starts, lambda i: F.concat(F.lit(mark), F.substring(framed, i, F.lit(n))))

        return F.concat(*[of_size(n) for n in SIZES])

    every = F.concat(grams(host, "h"), grams(path, "p"))
    return F.array_distinct(F.transform(every, lambda g: F.conv(F.substring(F.md5(g), 1, 6), 16, 10).cast("int") % BUCKETS))


def train(spark: SparkSession, labelled: list[tuple[int, str]] | None = None) -> list[float]:
    """Bucket weights from a labelled table of (label, url) whose size is bounded (hundreds of rows).

    An intercept takes the place after the last bucket.
    """
    rows = labelled or parted(labelled_urls())[0]
    if len(rows) > 2000:
        raise ValueError("the Gram form is for a small labelled table (2000 rows at most)")
    data = spark.createDataFrame([(i, float(y), u) for i, (y, u) in enumerate(rows)], "i int, y double, url string")
    seen = data.select("i", "y", buckets(host_of(F.col("url")), path_of(F.col("url"))).alias("b"))
    one = seen.agg(F.array_sort(F.collect_list(F.struct("i", "y", "b"))).alias("rows"))
    dot = lambda a, b: F.size(F.array_intersect(a["b"], b["b"])) / F.sqrt(F.size(a["b"]).cast("double") * F.size(b["b"])) + 1.0
    gram = one.select("rows", F.transform("rows", lambda a: F.transform("rows", lambda b: dot(a, b))).alias("gram"))
    # an aggregate between the two keeps the matrix from being inlined into every step
    gram = gram.agg(F.first("rows").alias("rows"), F.first("gram").alias("gram"))
    n = len(rows)
    fitted = gram.select(
        "rows",
        F.aggregate(
            F.sequence(F.lit(1), F.lit(STEPS)),
            F.array_repeat(F.lit(0.0), n),
            lambda c, _: F.transform(
                F.zip_with(
                    F.transform("gram", lambda line: F.aggregate(F.zip_with(line, c, lambda g, a: g * a), F.lit(0.0), lambda s, v: s + v)),
                    F.zip_with("rows", c, lambda r, a: F.struct(r["y"].alias("y"), a.alias("a"))),
                    lambda s, ra: ra["a"] * F.lit(1.0 - RATE * RIDGE) + F.lit(RATE) * (ra["y"] - F.lit(1.0) / (F.lit(1.0) + F.exp(-s))),
                ),
                lambda v: v,
            ),
        ).alias("c"),
    )
    parts = fitted.select(F.explode(F.arrays_zip("rows", "c")).alias("z")).select(F.col("z.c").alias("c"), F.col("z.rows.b").alias("b"))
    spread = parts.select(F.explode(F.concat("b", F.array(F.lit(BUCKETS)))).alias("k"), "c", F.size("b").alias("n"))
    per = F.sum(F.when(F.col("k") == BUCKETS, F.col("c")).otherwise(F.col("c") / F.sqrt(F.col("n").cast("double"))))
    weights = [0.0] * (BUCKETS + 1)
    for k, w in spread.groupBy("k").agg(per.alias("w")).collect():  # at most BUCKETS + 1 rows
        weights[k] = w
    return weights


def rule_of(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """(rule text, verdict) of the longest fitting rule, nulls without one."""
    text, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for h, p, v in sorted(rules, key=lambda r: len(r[0]) + len(r[1])):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        text, verdict = F.when(fits, F.lit(h + p)).otherwise(text), F.when(fits, F.lit(v)).otherwise(verdict)
    return text, verdict


def judge(pages: DataFrame, weights: list[float], rules=RULES, threshold: float = THRESHOLD) -> DataFrame:
    """page_id, url, host, path, rule, score (probability of block), verdict."""
    parts = pages.select("page_id", "url", host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"))
    b = buckets(F.col("host"), F.col("path"))
    table = F.lit(weights[:BUCKETS])
    scored = parts.withColumn("b", b).withColumn(
        "logit",
        F.lit(weights[BUCKETS]) + F.aggregate("b", F.lit(0.0), lambda s, k: s + F.element_at(table, k + 1)) / F.sqrt(F.greatest(F.size("b"), F.lit(1)).cast("double")),
    )
    rule, said = rule_of(F.col("host"), F.col("path"), rules)
    score = F.lit(1.0) / (F.lit(1.0) + F.exp(-F.col("logit")))
    return (
        scored.withColumn("score", score)
        .withColumn("rule", rule)
        .select("page_id", "url", "host", "path", "rule", "score", F.coalesce(said, F.when(F.col("score") >= threshold, "block").otherwise("allow")).alias("verdict"))
    )


def op3_url_filter(spark, sf_dir):
    """Verdict on every page's url."""
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet")
    return judge(pages, train(spark)).select("page_id", "host", "path", "rule", "verdict", F.round("score", 6).alias("score"))


def oracle() -> str:
    """DuckDB SQL of op3_url_filter: rules, training and scoring over the labelled rows as they are listed."""
    quoted = lambda t: "'" + t.replace("'", "''") + "'"
    rows = parted(labelled_urls())[0]
    labelled = ", ".join(f"({i}, {float(y)}::DOUBLE, {quoted(u)})" for i, (y, u) in enumerate(rows))
    host = r"translate(coalesce(regexp_extract(url, '^(?s:.*?)://([^/?#]*)', 1), ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    path = r"coalesce(regexp_extract(url, '^(?s:.*?)://[^/?#]*([^?#]*)', 1), '')"
    grams = lambda part, mark: " || ".join(f"list_transform(range(1, greatest(length({part}) + 2 - {n - 2}, 1)), lambda i: '{mark}' || substr('^' || {part} || '$', i::BIGINT, {n}))" for n in SIZES)
    buckets = f"list_distinct(list_transform({grams('host', 'h')} || {grams('path', 'p')}, lambda g: ('0x' || substr(md5(g), 1, 6))::BIGINT % {BUCKETS}))"
    fits = lambda h, p: f"(host = {quoted(h)} OR ends_with(host, {quoted('.' + h)})) AND starts_with(path, {quoted(p)})"
    longest = sorted(RULES, key=lambda r: -len(r[0]) - len(r[1]))
    rule = " ".join(f"WHEN {fits(h, p)} THEN {quoted(h + p)}" for h, p, _ in longest)
    said = " ".join(f"WHEN {fits(h, p)} THEN {quoted(v)}" for h, p, v in longest)
    return f"""
        WITH RECURSIVE labelled(i, y, url) AS (VALUES {labelled}),
        cut AS (SELECT i, y, {host} AS host, {path} AS path FROM labelled),
        seen AS (SELECT i, y, {buckets} AS b FROM cut),
        spread AS MATERIALIZED (SELECT i, unnest(b) AS k, len(b) AS n FROM seen),
        shared AS (SELECT a.i, c.i AS j, count(*) / sqrt(min(a.n)::DOUBLE * min(c.n)) AS s FROM spread a JOIN spread c USING (k) GROUP BY a.i, c.i),
        gram AS (SELECT a.i, list(coalesce(s, 0) + 1.0 ORDER BY c.i) AS line FROM labelled a CROSS JOIN labelled c LEFT JOIN shared ON shared.i = a.i AND shared.j = c.i GROUP BY a.i),
        all_rows AS MATERIALIZED (SELECT list(line ORDER BY i) AS g FROM gram), marks AS MATERIALIZED (SELECT list(y ORDER BY i) AS y FROM seen),
        step(n, c) AS (
            SELECT 0, list_transform(range(0, {len(rows)}), lambda x: 0::DOUBLE)
            UNION ALL
            SELECT n + 1, list_transform(range(1, {len(rows) + 1}), lambda k: c[k] * {1.0 - RATE * RIDGE!r} + {RATE!r} * (y[k] - 1 / (1 + exp(-list_dot_product(g[k], c)))))
            FROM step, all_rows, marks WHERE n < {STEPS}),
        done AS MATERIALIZED (SELECT c FROM step WHERE n = {STEPS}),
        fitted AS (SELECT i, unnest(b) AS k, c[i + 1] / sqrt(len(b)::DOUBLE) AS w FROM seen, done),
        weight AS (SELECT k, sum(w) AS w FROM fitted GROUP BY k), base AS (SELECT list_sum(c) AS w FROM done),
        parts AS (SELECT row_number() OVER () AS r, page_id, {host} AS host, {path} AS path FROM pages),
        held AS (SELECT *, {buckets} AS b FROM parts),
        summed AS (SELECT r, sum(w) AS s FROM (SELECT r, unnest(b) AS k FROM held) JOIN weight USING (k) GROUP BY r),
        scored AS (SELECT held.*, 1 / (1 + exp(-(base.w + coalesce(s, 0) / sqrt(greatest(len(b), 1)::DOUBLE)))) AS score FROM held CROSS JOIN base LEFT JOIN summed USING (r))
        SELECT page_id, host, path, CASE {rule} END AS rule, coalesce(CASE {said} END, CASE WHEN score >= {THRESHOLD} THEN 'block' ELSE 'allow' END) AS verdict, round(score, 6) AS score FROM scored
    """
