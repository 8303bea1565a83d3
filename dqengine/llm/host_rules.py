"""Quality rules judged per document and per host.

Every document gets counts over its whole text.  A document fails a rule on too few words, on repeated three-word
windows, on symbols, or on repeated lines.  Hosts add up their documents' failures; a beta prior fitted to all hosts
(moments of the overdispersed binomial) shrinks each host's failure rate, so that a host of few documents is not
judged by chance.  The host's verdict returns to its documents: a host above ``reject_above`` loses all of them, and any
other loses those that fail a rule, unless its shrunken rate lies credibly below the rates the prior expects.

All counting is built of SQL functions.  Repeated windows are found by sorting 64-bit numbers (the upper bits a
digest of the window, the lower its place); windows that meet there are compared by their full digest, so a text of n
words costs n log n and no rows are multiplied.  Documents are read once; the counts are cut off by a checkpoint,
and texts are never shuffled.

Defined cases: null text has no words and fails; null host is judged by no host, its documents by the prior's mean; ties do not occur (all counts);
repeated rows count as often as they stand; an empty table gives no rows; other columns stay where asked for.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import settled

SPACES = r"[\x20\x09-\x0D]+"
NON_SPACES = r"[^\x20\x09-\x0D]+"
SYMBOLS = "[^#*$%&|<>]+"
PLACE_BITS = 28
#: Most hosts that are sent to every executor; beyond it the verdicts are joined by shuffle.
BROADCAST_HOSTS = 100_000


def _window_digest(words: Column, i: Column) -> Column:
    return F.xxhash64(F.get(words, i), F.get(words, i + 1), F.get(words, i + 2))


def text_counts(df: DataFrame, text: str = "text") -> DataFrame:
    """``df`` with n_words, word_chars, n_symbols, n_lines, n_dup_lines, n_repeat_words of its whole texts."""
    body = F.coalesce(F.col(text), F.lit(""))
    kept = df.columns
    out = df.withColumn("_words", F.array_remove(F.split(body, SPACES), ""))
    out = out.withColumn("_lines", F.filter(F.split(body, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]")))
    out = out.select(
        *kept,
        "_words",
        F.size("_words").cast("long").alias("n_words"),
        (F.length(body) - F.length(F.regexp_replace(body, NON_SPACES, ""))).cast("long").alias("word_chars"),
        F.length(F.regexp_replace(body, SYMBOLS, "")).cast("long").alias("n_symbols"),
        F.size("_lines").cast("long").alias("n_lines"),
        (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long").alias("n_dup_lines"),
    )
    counts = ["n_words", "word_chars", "n_symbols", "n_lines", "n_dup_lines"]
    low = (1 << PLACE_BITS) - 1
    words = F.col("_words")
    packed = F.sort_array(
        F.transform(
            F.sequence(F.lit(0), F.size("_words") - 3),
            lambda i: _window_digest(words, i).bitwiseAND(F.lit(~low)).bitwiseOR(i.cast("long")),
        )
    )
    none = F.array().cast("array<bigint>")
    out = out.withColumn("_packed", F.when(F.col("n_words") >= 3, packed).otherwise(none))
    met = F.filter(
        F.col("_packed"),
        lambda x, k: F.coalesce(F.shiftright(x, PLACE_BITS) == F.shiftright(F.get("_packed", k - 1), PLACE_BITS), F.lit(False))
        | F.coalesce(F.shiftright(x, PLACE_BITS) == F.shiftright(F.get("_packed", k + 1), PLACE_BITS), F.lit(False)),
    )
    out = out.select(*kept, *counts, "_words", met.alias("_met"))
    full = F.sort_array(
        F.transform(
            F.col("_met"),
            lambda x: F.struct(
                _window_digest(words, x.bitwiseAND(F.lit(low)).cast("int")).alias("h"), x.bitwiseAND(F.lit(low)).alias("at")
            ),
        )
    )
    out = out.select(*kept, *counts, F.when(F.size("_met") > 0, full).alias("_full"))
    same = F.filter(
        F.col("_full"),
        lambda x, k: F.coalesce(x["h"] == F.get("_full", k - 1)["h"], F.lit(False))
        | F.coalesce(x["h"] == F.get("_full", k + 1)["h"], F.lit(False)),
    )
    out = out.select(*kept, *counts, F.sort_array(F.transform(same, lambda x: x["at"])).alias("_at"))
    covered = F.aggregate(
        F.transform(F.col("_at"), lambda p, k: F.coalesce(F.least(F.get("_at", k + 1) - p, F.lit(3)), F.lit(3))),
        F.lit(0).cast("long"),
        lambda total, x: total + x,
    )
    return out.select(*kept, *counts, F.coalesce(covered, F.lit(0)).cast("long").alias("n_repeat_words"))


def base_failure() -> Column:
    return (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))


def rule_failure() -> Column:
    """Any rule: too short or repetitive, over one symbol in ten words, over three of ten lines repeated."""
    return base_failure() | (10 * F.col("n_symbols") > F.col("n_words")) | (10 * F.col("n_dup_lines") > 3 * F.col("n_lines"))


def beta_prior(hosts: DataFrame, most: float = 1e6) -> tuple[float, float]:
    """(a, b) of the beta prior over the hosts' rates, by moments; one row comes to the driver.

    ``hosts`` has host_docs and host_failed.  Without overdispersion, or with one host, the prior is ``most`` strong.
    """
    n, k = F.col("host_docs").cast("double"), F.col("host_failed").cast("double")
    row = hosts.agg(
        F.count(F.lit(1)).alias("h"), F.sum(n).alias("n"), F.sum(k).alias("k"), F.sum(n * n).alias("nn"), F.sum(k * k / n).alias("kk")
    ).first()
    if not row["h"]:
        return 1.0, 1.0
    p = row["k"] / row["n"]
    even = p * (1 - p)
    # sum n_i (p_i - p)^2 = sum k_i^2/n_i - N p^2
    spread = row["kk"] - row["n"] * p * p
    room = row["n"] - row["nn"] / row["n"] - (row["h"] - 1)
    rho = (spread - (row["h"] - 1) * even) / (even * room) if even > 0 and room > 0 else 0.0
    strength = most if rho <= 1 / most else max(1e-3, min(most, (1 - rho) / rho))
    return p * strength, (1 - p) * strength


#: One-sided normal quantile (95 in 100) below the prior's mean, under which a host counts as cleaner than the others.
CLEANER = 1.645


def lenient_below(a: float, b: float) -> float:
    """The shrunken rate under which a host's documents are forgiven a failed rule: low in the prior of (a, b)."""
    p = a / (a + b)
    return p - CLEANER * (p * (1 - p) / (a + b + 1)) ** 0.5


def host_verdicts(counted: DataFrame, host: str, reject_above: float = 0.75) -> tuple[DataFrame, float, float]:
    """(host, host_docs, host_failed, host_rate, host_rejected), one row a host; and the prior."""
    hosts = (
        counted.filter(F.col(host).isNotNull())
        .groupBy(host)
        .agg(F.count(F.lit(1)).alias("host_docs"), F.count_if(F.col("rule_failed")).alias("host_failed"))
    )
    a, b = beta_prior(hosts)
    rate = (F.col("host_failed") + F.lit(a)) / (F.col("host_docs") + F.lit(a + b))
    return hosts.withColumn("host_rate", rate).withColumn("host_rejected", F.col("host_rate") > reject_above), a, b


def url_host(url: str) -> str:
    """The lower-cased host of a column of URLs, without a leading www."""
    return f"regexp_replace(lower(parse_url({url}, 'HOST')), '^www[.]', '')"


def judge(df: DataFrame, key: str = "doc_id", host: str = "source", text: str = "text", reject_above: float = 0.75) -> DataFrame:
    """One row a document: its key, host, counts, base_failed, rule_failed, the host's figures, kept.

    host_kept is the verdict of the short and repetitive documents and the rejected hosts alone.  ``host`` may be any
    expression of the columns, such as the host of a URL by ``url_host``.
    """
    if host not in df.columns:
        df, host = df.withColumn("host", F.expr(host)), "host"
    counted = text_counts(df.select(F.col(key), F.col(host), F.col(text)), text).drop(text)
    counted = settled(counted.withColumn("base_failed", base_failure()).withColumn("rule_failed", rule_failure()))
    verdicts, a, b = host_verdicts(counted, host, reject_above)
    if verdicts.limit(BROADCAST_HOSTS + 1).count() <= BROADCAST_HOSTS:
        verdicts = F.broadcast(verdicts)
    judged = counted.join(verdicts, host, "left").withColumn(
        "host_kept", ~F.col("base_failed") & ~F.coalesce(F.col("host_rejected"), F.lit(False))
    )
    strict = F.coalesce(F.col("host_rate"), F.lit(a / (a + b))) >= lenient_below(a, b)
    return judged.withColumn("kept", F.col("host_kept") & ~(F.col("rule_failed") & strict))
