"""URL filter: host and path rules, and for urls without a rule the ratio of two character models.

Urls that a rule allows train one smoothed variable-order Markov model, urls that a rule blocks the other. A url's score is the
difference of its log-likelihoods divided by its number of characters; the threshold is the one with the fewest errors on a
fifth of the ruled urls that trains nothing. Everything is DataFrame expressions; all ruled urls are counted. The model of a small
corpus meets the urls' characters by broadcast (``broadcast_grams`` rows at most); a larger one by a shuffle, but for its most
frequent grams. Both give the same scores.

Defined cases: a null url or one without ``://`` has an empty host and path and no score; without a score, or if either model
has no training url, the verdict is allow; repeated rows are judged one by one; other columns are not looked at.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, functions as F

from graftwork.plans.primitives import HOT, join_map
from graftwork.session import discard, stash

#: Fixed values of the production rules: action, host, path.
RULES = (
    ("block", "com", "/en/"),
    ("allow", "example.com", "/en/7"),
    ("allow", "net", "/de/"),
    ("block", "example.net", "/de/8"),
    ("block", "org", "/es/"),
)
ORDER = 4
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def parts(url: Column) -> tuple[Column, Column]:
    """(host, path) of a url; both empty if it has no ``://``."""
    at = F.locate("://", url)
    rest = F.when(at > 0, url.substr(at + 3, F.length(url))).otherwise(F.lit(""))
    rest = F.coalesce(rest, F.lit(""))
    host = F.regexp_extract(rest, r"^[^/?#]*", 0)
    path = F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)
    return F.translate(host, UPPER, LOWER), path


def longest_rule(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """(rule as host and path, action) of the longest rule that fits a url, or nulls."""
    rule, action = F.lit(None).cast("string"), F.lit(None).cast("string")
    for act, h, p in sorted(rules, key=lambda r: len(r[1] + r[2])):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        rule, action = F.when(fits, F.lit(h + p)).otherwise(rule), F.when(fits, F.lit(act)).otherwise(action)
    return rule, action


def grams(text: Column, order: int) -> Column:
    """Each character of a text, and its end, behind its ``order`` characters of context."""
    padded = F.concat(F.lit("\u0002" * order), text, F.lit("\u0003"))
    return F.transform(F.sequence(F.lit(1), F.length(text) + 1), lambda i: F.substring(padded, i, F.lit(order + 1)))


def train(judged: DataFrame, order: int = ORDER) -> DataFrame:
    """(gram, n, ratio): for every gram of any url, how often it stands in urls, and the log ratio of its last character's probability
    under both models.

    Lower orders are sums of the longest grams' counts. Witten-Bell smoothing: a context hands on mass in proportion to the number
    of different characters seen after it, and an unseen context hands on everything.
    """
    fits = (F.col("fold") != 0) & F.col("action").isNotNull()
    each = judged.where("size > 0").select(F.explode(grams(F.col("text"), order)).alias("gram"), F.lit(1).cast("long").alias("n"), (fits & (F.col("action") == "allow")).cast("long").alias("a"), (fits & (F.col("action") == "block")).cast("long").alias("b"))
    counts = stash(each.groupBy("gram").agg(F.sum("n").alias("n"), F.sum("a").alias("a"), F.sum("b").alias("b")), "url-grams")
    out = counts.select("gram", "n")
    for m in ("a", "b"):
        out = out.withColumn(f"p_{m}", F.lit(1.0 / 256))
    for k in range(order + 1):
        key = F.right(F.col("gram"), F.lit(k + 1))
        level = counts.groupBy(key.alias("key")).agg(F.sum("a").alias("n_a"), F.sum("b").alias("n_b"))
        before = F.substring(F.col("key"), F.lit(1), F.lit(k)) if k else F.lit("")
        context = level.groupBy(before.alias("context")).agg(*[f(F.col(f"n_{m}")).alias(f"{c}_{m}") for m in ("a", "b") for c, f in (("all", F.sum), ("kinds", lambda x: F.count_if(x > 0)))])
        own = F.substring(F.right(F.col("gram"), F.lit(k + 1)), F.lit(1), F.lit(k)) if k else F.lit("")
        out = out.withColumn("key", key).withColumn("context", own).join(level, "key").join(context, "context")
        for m in ("a", "b"):
            mass = F.col(f"all_{m}") + F.col(f"kinds_{m}")
            out = out.withColumn(f"p_{m}", F.when(mass > 0, (F.col(f"n_{m}") + F.col(f"kinds_{m}") * F.col(f"p_{m}")) / mass).otherwise(F.col(f"p_{m}")))
        out = out.select("gram", "n", "p_a", "p_b")
    model = stash(out.select("gram", "n", (F.log("p_a") - F.log("p_b")).alias("ratio")), "url-model")
    discard(counts)
    return model


def frequent(model: DataFrame) -> list[str]:
    """The grams that hold a large share of all characters (the first of every url does), at most ``HOT``."""
    total = model.agg(F.sum("n")).first()[0] or 0
    return [r["gram"] for r in model.where(F.col("n") * (2 * HOT) > total).orderBy(F.desc("n"), "gram").limit(HOT).select("gram").collect()]


def threshold(scored: DataFrame, step: float = 0.01) -> float:
    """The cut with the smallest sum of both error rates on the ruled urls kept from training; the driver sees one row."""
    held = scored.where("fold = 0 AND action IS NOT NULL AND score IS NOT NULL")
    bins = held.groupBy(F.floor(F.col("score") / step).alias("bin")).agg(F.count_if(F.col("action") == "allow").alias("a"), F.count_if(F.col("action") == "block").alias("b"))
    lists = bins.agg(F.array_sort(F.collect_list(F.struct("bin", "a", "b"))).alias("s"), F.sum("a").alias("all_a"), F.sum("b").alias("all_b"))
    start = F.struct(F.lit(0).cast("long").alias("a"), F.lit(0).cast("long").alias("b"), F.lit(1.0).alias("best"), F.lit(None).cast("long").alias("cut"))

    def below(acc, x):
        error = acc["a"] / F.col("all_a") + 1 - acc["b"] / F.col("all_b")
        better = error < acc["best"]
        return F.struct((acc["a"] + x["a"]).alias("a"), (acc["b"] + x["b"]).alias("b"), F.when(better, error).otherwise(acc["best"]).alias("best"), F.when(better, x["bin"]).otherwise(acc["cut"]).alias("cut"))

    row = lists.where("all_a > 0 AND all_b > 0").select(F.aggregate("s", start, below).alias("r")).select("r.cut").first()
    return row["cut"] * step if row is not None and row["cut"] is not None else 0.0


def judge(pages: DataFrame, rules=RULES, order: int = ORDER, broadcast_grams: int = 500_000) -> DataFrame:
    """page_id, host, path, rule, verdict, score for every page."""
    host, path = parts(F.col("url"))
    base = pages.select("page_id", host.alias("host"), path.alias("path"), F.pmod(F.crc32(F.coalesce("url", F.lit(""))), F.lit(5)).alias("fold"))
    rule, action = longest_rule(F.col("host"), F.col("path"), rules)
    base = base.withColumns({"rule": rule, "action": action, "text": F.concat("host", "path")}).withColumn("size", F.length("text"))
    model = train(base, order)
    trained = base.where("fold <> 0 AND action IS NOT NULL AND size > 0").agg(F.count_if(F.col("action") == "allow").alias("a"), F.count_if(F.col("action") == "block").alias("b")).first()
    if not (trained["a"] and trained["b"]):
        return base.select("page_id", "host", "path", "rule", F.coalesce("action", F.lit("allow")).alias("verdict"), F.lit(None).cast("double").alias("score"))
    each = base.withColumn("row", F.monotonically_increasing_id()).withColumn("gram", F.explode_outer(F.when(F.col("size") > 0, grams(F.col("text"), order))))
    keys = ["row", "page_id", "host", "path", "rule", "action", "fold"]
    if model.count() <= broadcast_grams:
        met = each.join(F.broadcast(model.select("gram", "ratio")), "gram", "left")
    else:
        met = join_map(each, "gram", model.select(F.col("gram").alias("_g"), "ratio").hint("merge"), "_g", frequent(model))
    scored = stash(met.groupBy(*keys).agg((F.sum("ratio") / F.count("ratio")).alias("score")), "url-scores")
    cut = threshold(scored)
    own = F.when(F.col("score").isNull() | (F.col("score") >= cut), "allow").otherwise("block")
    return scored.select("page_id", "host", "path", "rule", F.coalesce("action", own).alias("verdict"), F.col("score"))


def keep_allowed(pages: DataFrame, rules=RULES) -> DataFrame:
    """The distinct urls' verdicts joined to the pages, all columns, allowed ones only."""
    verdicts = judge(pages.select(F.col("url").alias("page_id"), "url").distinct(), rules).where("verdict = 'allow'").select(F.col("page_id").alias("allowed"))
    place = {c: f"_c{i}" for i, c in enumerate(pages.columns)}
    own = pages.select(*[F.col(f"`{c}`").alias(a) for c, a in place.items()])
    left = own.join(verdicts, F.col(place["url"]).eqNullSafe(F.col("allowed")), "left_semi")
    return left.select(*[F.col(a).alias(c) for c, a in place.items()])


def brute_force(rows: list[tuple[int, str | None]], rules=RULES, order: int = ORDER, step: float = 0.01) -> dict[int, tuple]:
    """The same in plain Python, for tests."""
    import math
    import re
    import zlib
    from collections import Counter, defaultdict

    out, train_rows, base = {}, {"allow": [], "block": []}, []
    for page, url in rows:
        m = re.match(r"(?s).*?://([^/?#]*)([^?#]*)", url or "")
        host, path = ("".join(c.lower() if "A" <= c <= "Z" else c for c in m[1]), m[2]) if m else ("", "")
        fit = [(len(h + p), h + p, a) for a, h, p in rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
        _, rule, action = max(fit, default=(0, None, None))
        base.append((page, host, path, rule, action, zlib.crc32((url or "").encode()) % 5))
        if action and base[-1][5] and host + path:
            train_rows[action].append(host + path)

    def model(texts):
        n, ctx = defaultdict(Counter), Counter()
        for t in texts:
            s = "\u0002" * order + t + "\u0003"
            for i in range(order, len(s)):
                for k in range(order + 1):
                    n[s[i - k : i]][s[i]] += 1

        def p(c, context):
            v = 1 / 256
            for k in range(order + 1):
                seen = n.get(context[order - k :])
                if seen:
                    v = (seen[c] + len(seen) * v) / (sum(seen.values()) + len(seen))
            return v

        return p

    models = {k: model(v) for k, v in train_rows.items()}
    scores = {}
    for page, host, path, *_ in base:
        t = "\u0002" * order + host + path + "\u0003"
        if host + path and all(train_rows.values()):
            each = [math.log(models["allow"](t[i], t[i - order : i]) / models["block"](t[i], t[i - order : i])) for i in range(order, len(t))]
            scores[page] = sum(each) / len(each)
    held = [(math.floor(scores[b[0]] / step), b[4]) for b in base if b[4] and not b[5] and b[0] in scores]
    na, nb = (sum(a == k for _, a in held) for k in ("allow", "block"))
    best, cut = 1.0, 0
    for x in sorted({k for k, _ in held}) if na and nb else ():
        e = sum(k < x and a == "allow" for k, a in held) / na + sum(k >= x and a == "block" for k, a in held) / nb
        if e < best:
            best, cut = e, x
    for page, host, path, rule, action, _ in base:
        s = scores.get(page)
        out[page] = (host, path, rule, action or ("allow" if s is None or s >= cut * step else "block"), s)
    return out
