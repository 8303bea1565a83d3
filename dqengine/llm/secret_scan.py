"""Secret scans: token-like candidates judged by a random forest.

Candidates are of two kinds: runs of 16 or more token characters with a digit and a letter, and whatever of eight or more
characters is assigned to a word that names a secret.  They are found with the words before and after them.  A forest
of decision trees then removes false positives by length, changes of character class, shares of digits, upper case and
other marks, variety, coverage by dictionary words, path marks, and neighbouring words.
The dictionary has fixed words of code and the words that stand in many documents (``corpus_words``).  The forest
is trained on the driver from labelled findings, ``labelled_findings`` by default: a fixed number of generated ones
of each kind.  The trees become nested CASE expressions, so scoring is part of the scan's generated code.

Defined cases: null and empty texts have no candidate; equal candidates of a text are separate findings; a
finding whose vote equals the threshold counts as a secret; texts of any length are scanned whole, each token once; an
empty table gives no rows; other columns stay where asked for.
"""

from __future__ import annotations

import random
import re
from functools import lru_cache

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MARKS = "A-Za-z0-9+/_-"
#: A run that begins where a token does and holds a digit and a letter; each character is passed once.
RUN = rf"(?<![{MARKS}])(?=[A-Za-z+/_-]*+[0-9])(?=[0-9+/_-]*+[A-Za-z])[{MARKS}]{{16,}}+={{0,2}}+"
AFTER = rf"(?=(?:[^\n{MARKS}]{{1,6}}+([A-Za-z]{{1,24}}+))?+)"
CANDIDATE = rf"(?:(?<![A-Za-z])([A-Za-z]{{1,24}}+)([^\n{MARKS}]{{1,6}}+))?+({RUN}){AFTER}"

# Words of keys and code that fill identifiers, words that name a secret, words that name a harmless value.
DICTIONARY = (
    "about access account action address after again also amount api application array async auth author back base before between body bool build "
    "cache call case change char check class clean client close code column config content context control count create data date default delete "
    "description detail device display document download element email empty enable end error event example false field file filter final first float format "
    "from function get global group handler hash head header height help home host html http image index info init input insert int item java json "
    "key label language last length level library license line link list load local log main manager map message method mode model module name "
    "network new next node null number object offset open option order output page param parent parse password path pattern people place point port "
    "print process product project property protocol query read record release remove report request resource response result return right root row run sample "
    "save schema script search section select server service session set setting size source start state static status step stop store stream string style "
    "system table target task template test text that the this thread time title token tool total tree true type update upload url user util value "
    "version view void when where width window with word work world write year your"
).split()
SECRET_WORDS = "token secret password passwd pwd key apikey auth bearer credential credentials access private signature session cookie".split()
HARMLESS_WORDS = "sha commit hash md5 checksum digest etag uuid guid version build revision example sample test id blob tree integrity file path".split()

_NAMES = "|".join(sorted(SECRET_WORDS, key=lambda w: (-len(w), w)))
#: The mark of an assignment to a word that names a secret, and the assignment.
ASSIGNED_MARK = rf"[:=](?<=(?i:{_NAMES})[\"'` ]{{0,2}}[:=])"
ASSIGNED = rf"(?i:({_NAMES}))([\"'` ]{{0,2}}[:=][ \t]{{0,2}}[\"'`]?)([^\s\"'`,;]{{8,}}+)(?=[\"'`,; ]{{0,3}}+([A-Za-z]{{1,24}}+)?+)"

FEATURES = (
    "length", "changes", "digits", "uppers", "others", "variety", "coverage", "slashes", "words", "hexonly", "uuid", "secretword", "harmlessword",
    "harmlessnext", "assigned", "repeated",
)

_HEX = "^[0-9a-fA-F]+$"
_UUID = "^[0-9a-fA-F]{8}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{12}$"
_REPEATED = "000000|111111|aaaaaa|xxxxxx|XXXXXX|123456|abcdef|ABCDEF"


def in_order(words) -> list[str]:
    """Longer words first, as alternatives of a pattern."""
    return sorted(set(words), key=lambda w: (-len(w), w))


@lru_cache
def _any_of(words: tuple) -> re.Pattern:
    return re.compile("|".join(in_order(words)))


def finding_features(word: str, between: str, found: str, after: str = "", words=DICTIONARY) -> dict[str, float]:
    """The features of one finding; the SQL form below computes the same."""
    lower = found.lower()
    runs = re.sub("[^A-Za-z0-9]+", "-", re.sub("[a-z]+", "a", re.sub("[A-Z]+", "A", re.sub("[0-9]+", "0", found))))
    rest = _any_of(tuple(words)).sub("", lower)
    n = len(found)
    return {
        "length": float(n),
        "changes": len(runs) / n,
        "digits": len(re.sub("[^0-9]+", "", found)) / n,
        "uppers": len(re.sub("[^A-Z]+", "", found)) / n,
        "others": len(re.sub("[A-Za-z0-9+/_=-]+", "", found)) / n,
        "variety": len(set(found)) / n,
        "coverage": (n - len(rest)) / n,
        "slashes": float(len(re.sub("[^/]+", "", found))),
        "words": float(len(re.sub("[^_-]+", "", found))),
        "hexonly": float(bool(re.search(_HEX, found))),
        "uuid": float(bool(re.search(_UUID, found))),
        "secretword": float(word.lower() in SECRET_WORDS),
        "harmlessword": float(word.lower() in HARMLESS_WORDS),
        "harmlessnext": float(after.lower() in HARMLESS_WORDS),
        "assigned": float(bool(re.search("[=:\"'`]", between))),
        "repeated": float(bool(re.search(_REPEATED, found))),
    }


def feature_sql(at: str = "", words=DICTIONARY) -> dict[str, str]:
    """The features as SQL over columns word, between, candidate, after, or the fields of a struct named in ``at``."""
    quote = lambda s: "'" + s.replace("\\", "\\\\").replace("'", "\\'") + "'"
    n = f"cast(length({at}candidate) as double)"
    left = lambda p: f"cast(length(regexp_replace({at}candidate, {quote(p)}, '')) as double)"
    runs = f"{at}candidate"
    for pattern, mark in (("[0-9]+", "0"), ("[A-Z]+", "A"), ("[a-z]+", "a"), ("[^A-Za-z0-9]+", "-")):
        runs = f"regexp_replace({runs}, {quote(pattern)}, '{mark}')"
    flag = lambda s: f"cast({s} as double)"
    among = lambda which, names: f"lower({at}{which}) in (" + ", ".join(map(quote, names)) + ")"
    return {
        "length": n,
        "changes": f"length({runs}) / {n}",
        "digits": left("[^0-9]+") + f" / {n}",
        "uppers": left("[^A-Z]+") + f" / {n}",
        "others": left("[A-Za-z0-9+/_=-]+") + f" / {n}",
        "variety": f"size(array_distinct(split({at}candidate, ''))) / {n}",
        "coverage": f"({n} - length(regexp_replace(lower({at}candidate), {quote('|'.join(in_order(words)))}, ''))) / {n}",
        "slashes": left("[^/]+"),
        "words": left("[^_-]+"),
        "hexonly": flag(f"{at}candidate rlike {quote(_HEX)}"),
        "uuid": flag(f"{at}candidate rlike {quote(_UUID)}"),
        "secretword": flag(among("word", SECRET_WORDS)),
        "harmlessword": flag(among("word", HARMLESS_WORDS)),
        "harmlessnext": flag(among("after", HARMLESS_WORDS)),
        "assigned": flag(f"{at}between rlike " + quote("[=:\"'`]")),
        "repeated": flag(f"{at}candidate rlike {quote(_REPEATED)}"),
    }


def corpus_words(df: DataFrame, text: str = "text", share: float = 0.005, least: int = 20, most: int = 300) -> list[str]:
    """Words of four letters or more that stand alone in ``share`` of all documents (``least`` at least), the ``most``
    frequent of them; counted over all whole texts, what comes to the driver is bounded by ``most``."""
    tokens = F.split(F.lower(F.col(text)), f"[^{MARKS}]+")
    own = F.array_distinct(F.filter(tokens, lambda w: F.length(w).between(4, 12) & w.rlike("^[a-z]+$")))
    counts = df.select(F.explode(own).alias("word")).groupBy("word").agg(F.count(F.lit(1)).alias("n"))
    bound = max(least, int(share * df.filter(F.col(text).isNotNull()).count()))
    return sorted(r["word"] for r in counts.filter(F.col("n") >= bound).orderBy(F.desc("n"), "word").limit(most).collect())


def labelled_findings(each: int = 250, seed: int = 11, words=DICTIONARY) -> list[tuple[str, str, str, str, int]]:
    """(word before, marks between, candidate, word after, 1 for a secret): ``each`` generated findings of each kind;
    ``words`` fill the harmless ones."""
    draw = random.Random(seed)
    words = sorted(words)
    hexes, plain = "0123456789abcdef", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"
    word = lambda: draw.choice(words)
    chars = lambda a, n: "".join(draw.choices(a, k=n))
    named = lambda: draw.choice([' = "', "=", ": ", ":", ' = \'', '": "', " "])
    kinds = [
        # secrets
        (lambda: (draw.choice(SECRET_WORDS), named(), chars(hexes, draw.choice([32, 40, 40, 48, 64]))), 1),
        (lambda: (draw.choice(SECRET_WORDS), named(), chars(hexes.upper(), draw.choice([32, 40, 64]))), 1),
        (lambda: (draw.choice(SECRET_WORDS), named(), chars(plain, draw.randint(20, 64))), 1),
        (lambda: (draw.choice(SECRET_WORDS), named(), chars(plain + "+/", draw.randint(27, 60)) + "="), 1),
        (lambda: (draw.choice(["", word()]), named(), draw.choice(["ghp_", "sk-", "xoxb-", "AKIA", "glpat-"]) + chars(plain, draw.randint(20, 40))), 1),
        # without a digit, short, or with marks of all kinds
        (lambda: (draw.choice(SECRET_WORDS), named(), chars(plain[:52], draw.randint(20, 40))), 1),
        (lambda: (draw.choice(SECRET_WORDS), draw.choice([' = "', "=", ": ", ": '"]), chars(plain + "!#$%&*@^~?", draw.randint(8, 20))), 1),
        (lambda: (draw.choice(SECRET_WORDS), draw.choice([' = "', "=", ": "]), ".".join(chars(plain + "_-", n) for n in (20, draw.randint(30, 80), 27))), 1),
        # harmless
        (lambda: (draw.choice(SECRET_WORDS), draw.choice([" = ", "=", ": "]), draw.choice([".", "_", "-", ""]).join(word() for _ in range(draw.randint(2, 4))) + draw.choice(["", "()", "[0]"])), 0),
        (lambda: (draw.choice(SECRET_WORDS), draw.choice([" = ", "=", ": "]), draw.choice(["${", "<", "%", "os.environ[", "{{"]) + word() + "_" + word() + draw.choice(["}", ">", "%", "]", "}}"])), 0),
        (lambda: (draw.choice(HARMLESS_WORDS), named(), chars(hexes, draw.choice([32, 40, 64]))), 0),
        (lambda: (draw.choice(["", word(), "id"]), named(), "-".join(chars(hexes, n) for n in (8, 4, 4, 4, 12))), 0),
        (lambda: (draw.choice(["", word()]), draw.choice([" ", ": ", "/"]), "/".join(word() for _ in range(draw.randint(3, 6))) + str(draw.randint(1, 99))), 0),
        (lambda: (draw.choice(["", word()]), draw.choice([" ", ".", "("]), "_".join(word() for _ in range(draw.randint(3, 5))) + f"_{draw.randint(0, 999)}"), 0),
        (lambda: (word(), " ", "".join(word().title() for _ in range(draw.randint(3, 6))) + str(draw.randint(1, 9))), 0),
        (lambda: (draw.choice(SECRET_WORDS), named(), draw.choice(["xxxxxx", "000000", "123456", "abcdef"]) * draw.randint(3, 6) + "a1"), 0),
        (lambda: (word(), " ", f"{draw.randint(1990, 2030)}-{draw.randint(1, 12):02d}-{draw.randint(1, 28):02d}T{draw.randint(0, 23):02d}-{draw.randint(0, 59):02d}-00Z"), 0),
        (lambda: (word(), " ", word() + "-" + word() + "-" + str(draw.randint(10**6, 10**9)) + "-" + word()), 0),
    ]
    after = lambda: draw.choice(["", word(), word()])
    return [(*make(), after() if label or draw.random() < 0.8 else draw.choice(HARMLESS_WORDS), label) for make, label in kinds for _ in range(each)]


def grow_forest(rows: np.ndarray, labels: np.ndarray, trees: int = 15, depth: int = 6, seed: int = 5) -> list:
    """Trees as nested (feature, bound, left, right) with the share of secrets in the leaves: Gini splits of bootstrap rows."""
    rng = np.random.default_rng(seed)
    tries = max(1, int(round(rows.shape[1] ** 0.5)))

    def grow(at: np.ndarray, deep: int):
        y = labels[at]
        share = float(y.mean())
        if deep == depth or share in (0.0, 1.0) or len(at) < 8:
            return round(share, 4)
        best = None
        for f in rng.choice(rows.shape[1], tries, replace=False):
            order = np.argsort(rows[at, f], kind="stable")
            x, hits = rows[at, f][order], np.cumsum(y[order])
            cut = np.flatnonzero(x[1:] > x[:-1])
            if not len(cut):
                continue
            left, n = cut + 1.0, len(at)
            a, b = hits[cut] / left, (hits[-1] - hits[cut]) / (n - left)
            impurity = left * a * (1 - a) + (n - left) * b * (1 - b)
            k = int(np.argmin(impurity))
            if best is None or impurity[k] < best[0]:
                best = (impurity[k], int(f), float(round((x[cut[k]] + x[cut[k] + 1]) / 2, 6)))
        if best is None:
            return round(share, 4)
        low = rows[at, best[1]] <= best[2]
        if low.all() or not low.any():
            return round(share, 4)
        return (best[1], best[2], grow(at[low], deep + 1), grow(at[~low], deep + 1))

    return [grow(rng.integers(0, len(labels), len(labels)), 0) for _ in range(trees)]


@lru_cache
def default_forest(words: tuple = ()) -> tuple:
    """The forest of the fixed dictionary and ``words``."""
    known = tuple(in_order([*DICTIONARY, *words]))
    return tuple(train(labelled_findings(words=known), known))


def train(findings: list[tuple[str, str, str, str, int]], words=DICTIONARY, **options) -> list:
    made = [finding_features(w, b, c, after, words) for w, b, c, after, _ in findings]
    rows = np.array([[x[f] for f in FEATURES] for x in made])
    return grow_forest(rows, np.array([x[-1] for x in findings]), **options)


def vote(forest, features: dict[str, float]) -> float:
    total = 0.0
    for node in forest:
        while isinstance(node, tuple):
            node = node[2] if features[FEATURES[node[0]]] <= node[1] else node[3]
        total += node
    return total / len(forest)


def vote_sql(forest, prefix: str = "") -> str:
    """The forest's vote as a SQL expression over the feature columns."""

    def branch(node) -> str:
        if not isinstance(node, tuple):
            return f"{node:.4f}D"
        return f"CASE WHEN {prefix}{FEATURES[node[0]]} <= {node[1]!r}D THEN {branch(node[2])} ELSE {branch(node[3])} END"

    return "(" + " + ".join(branch(t) for t in forest) + f") / {len(forest)}.0D"


#: Names of the output; columns of the input that bear them are left out.
RESERVED = ("ordinal", "_match", "word", "between", "candidate", "after", "score", "is_secret", *FEATURES)


def matches(text: str) -> Column:
    """Candidates of a text as structs: runs in order, then what is assigned to a secret's name and is no run."""
    t = F.col(text)

    def found(pattern: str) -> Column:
        parts = [F.regexp_extract_all(t, F.lit(pattern), F.lit(i)) for i in (1, 2, 3, 4)]
        names = ("word", "between", "candidate", "after")
        return F.arrays_zip(*[p.alias(n) for p, n in zip(parts, names)])

    none = F.array().cast("array<struct<word:string,between:string,candidate:string,after:string>>")
    runs = F.when(t.rlike(RUN), found(CANDIDATE)).otherwise(none)
    named = F.filter(found(ASSIGNED), lambda m: ~m["candidate"].rlike(f"^{RUN}$"))
    return F.concat(runs, F.when(t.rlike(ASSIGNED_MARK), named).otherwise(none))


def candidates(df: DataFrame, text: str = "text") -> DataFrame:
    """``df``'s columns but the text, with one row a candidate: ordinal, word, between, candidate, after."""
    kept = [c for c in df.columns if c not in (text, *RESERVED)]
    some = F.col(text).rlike(RUN) | F.col(text).rlike(ASSIGNED_MARK)
    out = df.filter(some).select(*kept, F.posexplode(matches(text)).alias("ordinal", "_match"))
    return out.select(*kept, "ordinal", "_match.*")


def findings(df: DataFrame, forest=None, threshold: float = 0.5, text: str = "text", words: list[str] | None = None) -> DataFrame:
    """Candidates with their features, ``score`` and ``is_secret``; ``words``: those of the corpus, counted if not given."""
    words = tuple(corpus_words(df, text) if words is None else words)
    forest = forest or default_forest(words)
    found = candidates(df, text)
    scored = found.select("*", *[F.expr(e).cast("double").alias(name) for name, e in feature_sql("", (*DICTIONARY, *words)).items()])
    return scored.withColumn("score", F.expr(vote_sql(forest))).withColumn("is_secret", F.col("score") >= threshold)


MASK = "[SECRET]"


def redact(df: DataFrame, forest=None, threshold: float = 0.5, text: str = "text", length: str | None = "n_chars", words: list[str] | None = None) -> DataFrame:
    """``df`` with every confirmed secret masked where it stands as a token.  No row is dropped.

    The forest votes inside each row: candidates of a text are an array, never rows of their own.
    """
    words = tuple(corpus_words(df, text) if words is None else words)
    forest = forest or default_forest(words)
    features = feature_sql("c.", (*DICTIONARY, *words))
    featured = "transform(__dq_c, c -> named_struct('candidate', c.candidate, " + ", ".join(f"'{n}', {e}" for n, e in features.items()) + "))"
    secret = f"transform(filter({featured}, f -> {vote_sql(forest, 'f.')} >= {threshold}D), f -> f.candidate)"
    # a secret goes before the parts of it
    secret = f"array_sort({secret}, (x, y) -> length(y) - length(x))"
    out = df.withColumn("__dq_c", F.array_distinct(matches(text))).withColumn("__dq_s", F.when(F.size("__dq_c") > 0, F.expr(secret)))
    quoted = lambda x: F.concat(F.lit(f"(?<![{MARKS}])\\Q"), x, F.lit(f"\\E(?![{MARKS}])"))
    # one value holds the text before and after, so that nothing is looked for twice
    clean = F.aggregate(F.col("__dq_s"), F.col(text), lambda t, x: F.regexp_replace(t, quoted(x), F.lit(MASK)))
    out = out.withColumn("__dq_t", F.when(F.size("__dq_s") > 0, clean))
    out = out.withColumn(text, F.coalesce("__dq_t", text))
    if length and length in df.columns:
        out = out.withColumn(length, F.coalesce(F.length("__dq_t").cast("long"), F.col(length)))
    return out.select(*df.columns)
