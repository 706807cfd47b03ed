"""Secret scans with DataFrame functions only: candidates, their features, and a random forest as an expression.

A candidate is a long run of a word with a digit in it, without the quotes and name around it. A small random
forest, trained on labelled findings, judges it by length, character transitions, dictionary coverage,
path and neighbouring words; its trees are compiled to CASE expressions, so that scoring stays in the JVM
and no row is moved.
"""

from __future__ import annotations

import random
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

LEAST = 12
RUN = rf"[A-Za-z0-9+/_.\-]{{{LEAST},}}={{0,2}}(?![A-Za-z0-9+/_.\-])"
ASSIGNED = r"[\"'`\\]*[=:]+>?[\"'`\\]*"
NAME = rf"[A-Za-z_][A-Za-z0-9_.\-]{{0,39}}{ASSIGNED}"
#: Words near a secret, words near something harmless, frequent letter pairs, dictionary words.
NEAR_SECRET = "token|secret|passw|passphrase|pwd|api.?key|apikey|access.?key|private.?key|auth|bearer|credential|client.?key|signing|webhook"
NEAR_HARMLESS = "commit|sha1|sha256|sha512|md5|checksum|digest|hash|uuid|guid|build|version|phone|tel|card|order|invoice|isbn|example|sample|dummy|placeholder|fake|test|revision|image|serial"
PAIRS = "th|he|in|er|an|re|on|at|en|nd|ti|es|or|te|of|ed|is|it|al|ar|st|to|nt|ng|se|ha|as|ou|io|le|ch|ie|de|ge|be|un|qu|la|el|os"
DICTIONARY = "test|example|sample|dummy|your|here|change|this|placeholder|insert|value|string|user|name|admin|config|index|data|file|page|home|image|server|local|host|http|www|mail|version|release|update|report|table|column|number|service|client|default|system|project|package|module|class|static|public|model|input|output|north|south|summer|winter"
PREFIXES = r"^(?:AKIA|ASIA|ghp_|gho_|ghs_|github_pat_|glpat-|sk-|sk_live_|rk_live_|xox[abprs]-|AIza|eyJ|ya29\.|SG\.|npm_|dop_v1_)"

FEATURES = ("length", "digits", "upper", "hex", "only_digits", "variety", "changes", "pairs", "covered", "prefix", "dots", "slashes", "pathlike", "runs", "near_secret", "near_harmless", "in_test_path")


def _count(text: Column, pattern: str) -> Column:
    return F.regexp_count(text, F.lit(pattern)).cast("double")


def candidates(text: Column) -> Column:
    """Array of struct(value, before, after): every long run with digits, and what stands beside it.

    A word is cut into all its runs, so that one without blanks (JSON, a query string, a row with commas)
    gives as many candidates as it holds. Before the first run stand the words before; before a later one
    only what lies between the two and its own name.
    """
    def one(words: Column, i: Column, runs: Column, gaps: Column, k: Column) -> Column:
        run, gap = F.get(runs, k), F.get(gaps, k)
        name = F.regexp_extract(run, f"^{NAME}(?={RUN})", 0)
        value = F.regexp_replace(F.substr(run, F.length(name) + 1), r"\.+$", "")
        # a run that another follows behind a sign of assignment is that one's name
        close = F.when(gap.rlike(rf"^{ASSIGNED}$"), F.concat(F.get(runs, k - 1), gap)).otherwise(gap)
        first = F.concat_ws(" ", F.get(words, i - 3), F.get(words, i - 2), F.get(words, i - 1), F.concat(gap, name))
        before = F.when(k == 0, first).otherwise(F.concat(close, name))
        after = F.when(k == F.size(runs) - 1, F.coalesce(F.get(words, i + 1), F.lit(""))).otherwise(F.get(gaps, k + 1))
        return F.struct(value.alias("value"), F.lower(F.right(before, F.lit(60))).alias("before"), F.lower(F.substr(after, F.lit(1), F.lit(30))).alias("after"))

    def of_word(words: Column, i: Column) -> Column:
        word = F.get(words, i)
        pieces = F.array(F.struct(F.regexp_extract_all(word, F.lit(f"(?:{NAME})?{RUN}"), F.lit(0)).alias("runs"), F.split(word, f"(?:{NAME})?{RUN}", -1).alias("gaps")))
        each = lambda p: F.transform(F.sequence(F.lit(0), F.size(p["runs"]) - 1), lambda k: one(words, i, p["runs"], p["gaps"], k))
        return F.flatten(F.transform(F.filter(pieces, lambda p: F.size(p["runs"]) > 0), each))

    def among(words: Column) -> Column:
        places = F.filter(F.sequence(F.lit(0), F.size(words) - 1), lambda i: (F.length(F.get(words, i)) >= LEAST) & F.get(words, i).rlike("[0-9]") & F.get(words, i).rlike(RUN))
        return F.filter(F.flatten(F.transform(places, lambda i: of_word(words, i))), lambda c: (F.length(c["value"]) >= LEAST) & c["value"].rlike("[0-9]") & ~c["value"].rlike(r"^[0-9.+\-/]{1,15}$"))

    # the words are a lambda's variable, so that the text is cut once
    found = F.get(F.transform(F.array(F.split(text, r"[\s|]+")), among), 0)
    none = F.array().cast("array<struct<value:string,before:string,after:string>>")
    return F.coalesce(F.when(text.rlike(rf"[0-9]") & text.rlike(RUN), found), none)


def features(c: Column, path: Column) -> dict[str, Column]:
    """The forest's numbers for a candidate struct; path is the file's, empty where there is none."""
    value = c["value"]
    size = F.length(value).cast("double")
    low = F.lower(value)
    flag = lambda x: F.when(x, 1.0).otherwise(0.0)
    covered = F.aggregate(F.regexp_extract_all(low, F.lit(f"({DICTIONARY})")), F.lit(0), lambda a, w: a + F.length(w)).cast("double")
    return {
        "length": size,
        "digits": _count(value, "[0-9]") / size,
        "upper": _count(value, "[A-Z]") / size,
        "hex": flag(value.rlike("^[0-9a-f]+$") | value.rlike("^[0-9A-F]+$")),
        "only_digits": flag(value.rlike(r"^[0-9.\-+]+$")),
        "variety": F.size(F.array_distinct(F.split(value, ""))).cast("double") / F.sqrt(size),
        "changes": (_count(value, "(?<=[A-Za-z])[0-9]") + _count(value, "(?<=[0-9])[A-Za-z]") + _count(value, "(?<=[a-z])[A-Z]")) / size,
        "pairs": _count(low, f"(?={PAIRS})") / size,
        "covered": covered / size,
        "prefix": flag(value.rlike(PREFIXES)),
        "dots": _count(value, r"\."),
        "slashes": _count(value, "/"),
        "pathlike": flag(value.rlike(r"^[A-Za-z0-9_.\-]*(/[A-Za-z0-9_.\-]+){2,}$") | value.rlike(r"\.[a-z]{2,4}$")),
        "runs": flag(value.rlike(r"(.)\1{3,}|0123|1234|abcd|xxxx")),
        "near_secret": flag(c["before"].rlike(NEAR_SECRET)),
        "near_harmless": flag(F.concat(c["before"], F.lit(" "), c["after"]).rlike(NEAR_HARMLESS)),
        "in_test_path": flag(F.lower(path).rlike("test|example|fixture|mock|sample|docs/")),
    }


def labelled_findings(seed: int = 11, each: int = 600) -> list[tuple[str, str, int]]:
    """(text, path, label) of made-up findings, one candidate each: 1 a secret, 0 something that looks like one."""
    rng = random.Random(seed)
    letters, hexes = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789", "0123456789abcdef"
    take = lambda chars, n: "".join(rng.choice(chars) for _ in range(n))
    filler = lambda: " ".join("".join(rng.choice(PAIRS.split("|")) for _ in range(rng.randint(1, 4))) for _ in range(rng.randint(3, 6)))
    out = []
    names = ("token", "secret", "api_key", "password", "auth_token", "access_key", "private_key", "client_secret", "bearer", "credential")
    files = ("src/app/settings.py", "config/prod.env", "deploy/values.yaml", "", "", "")
    tests = ("tests/test_login.py", "docs/example.md", "fixtures/keys.json", "", "", "src/app/main.py")
    def secret() -> str:
        kind = rng.randrange(7)
        body = (take(hexes, rng.choice((32, 40, 64))), take(letters, rng.randint(20, 48)) + "7", take(letters + "+/", 43) + "9=", "ghp_" + take(letters, 35) + "4", "AKIA" + take(letters.upper(), 15) + "3", "sk_live_" + take(letters, 23) + "5", "eyJ" + take(letters, 30) + "." + take(letters, 40) + "8")[kind]
        return body
    for _ in range(each):
        name = rng.choice(names)
        form = rng.choice(('{n} = "{v}"', "{n}: {v}", "{n}='{v}'", "{n}={v}", '"{n}": "{v}",', "{n} {v}"))
        out.append((f"{filler()} {form.format(n=name, v=secret())} {filler()}", rng.choice(files), 1))
        if rng.random() < 0.15:
            out.append((f"{filler()} {rng.choice(('ghp_' + take(letters, 35) + '2', 'AKIA' + take(letters.upper(), 15) + '6', 'sk_live_' + take(letters, 23) + '1'))} {filler()}", rng.choice(files), 1))
        word = lambda: "".join(rng.choice(PAIRS.split("|")) for _ in range(rng.randint(2, 5)))
        no = rng.randrange(13)
        harmless = (
            f"commit {take(hexes, 40)}", f"md5 checksum {take(hexes, 31)}3", f"uuid {take(hexes, 8)}-{take(hexes, 4)}-4{take(hexes, 3)}-a{take(hexes, 3)}-{take(hexes, 12)}", f"{take('0123456789', 16)}", f"card {take('0123456789', 16)}",
            f"{word()}.{rng.randint(10, 99)}@mail{rng.randint(1, 9)}.example.com", f"/usr/lib/{word()}/{word()}{rng.randint(1, 9)}.so", f"https://www.{word()}.com/{word()}/{rng.randint(100, 9999)}", f"token = your-token-here-{rng.randint(100, 999)}", f"api_key = xxxxxxxxxxxxxxxx{rng.randint(1000, 9999)}",
            f"password: example_password_{rng.randint(1, 99)}", f"{word()}_{word()}_{word()}{rng.randint(1, 999)}", f"version-{rng.randint(1, 9)}.{rng.randint(1, 99)}.{rng.randint(1, 99)}-{word()}",
        )[no]
        out.append((f"{filler()} {harmless} {filler()}", rng.choice(tests), 0))
    return out


def grow(x: np.ndarray, y: np.ndarray, trees: int = 15, depth: int = 5, seed: int = 3) -> list:
    """Random forest: each tree sees a bootstrap of the rows and, at each split, some of the features."""
    rng = np.random.default_rng(seed)

    def node(rows: np.ndarray, left: int):  # noqa: ANN202
        share = float(y[rows].mean())
        if not left or share in (0.0, 1.0) or len(rows) < 6:
            return share
        best = None
        for f in rng.choice(x.shape[1], max(2, int(np.sqrt(x.shape[1])) + 1), replace=False):
            v = x[rows, f]
            cuts = np.unique(v)
            if len(cuts) < 2:
                continue
            for cut in (cuts[:-1] + cuts[1:])[:: max(1, len(cuts) // 24)] / 2:
                low = y[rows][v <= cut]
                high = y[rows][v > cut]
                gini = sum(len(p) * p.mean() * (1 - p.mean()) for p in (low, high) if len(p))
                if best is None or gini < best[0]:
                    best = (gini, int(f), float(cut))
        if best is None:
            return share
        side = x[rows, best[1]] <= best[2]
        return best[1], best[2], node(rows[side], left - 1), node(rows[~side], left - 1)

    return [node(rng.integers(0, len(y), len(y)), depth) for _ in range(trees)]


def as_column(forest: list, values: list[Column]) -> Column:
    """The mean of all trees as one expression."""

    def one(tree) -> Column:  # noqa: ANN001
        if isinstance(tree, float):
            return F.lit(tree)
        f, cut, low, high = tree
        return F.when(values[f] <= cut, one(low)).otherwise(one(high))

    return reduce(lambda a, b: a + b, map(one, forest)) / float(len(forest))


def train(spark: SparkSession, findings: list[tuple[str, str, int]] | None = None) -> list:
    """A forest from labelled findings, by default made-up ones: a few thousand rows at most, a stated bound."""
    rows = labelled_findings() if findings is None else findings[:20_000]
    # as Arrow columns: rows would be pickled anew by Python workers, which stay beside those of the other operators
    columns = [pa.array([r[k] for r in rows], t) for k, t in enumerate((pa.string(), pa.string(), pa.int32()))]
    frame = spark.createDataFrame(pa.table(columns, names=["text", "path", "label"]))
    told = frame.select("label", "path", F.explode(candidates(F.col("text"))).alias("c"))
    got = told.select("label", *[v.alias(k) for k, v in features(F.col("c"), F.col("path")).items()]).collect()
    x = np.array([[r[k] for k in FEATURES] for r in got])
    return grow(x, np.array([float(r.label) for r in got]))


def scan(docs: DataFrame, forest: list, threshold: float = 0.5, path_col: str | None = None) -> DataFrame:
    """docs with n_candidates, findings (array of value, score) and redacted, its text with each found value as [secret].

    Null and empty texts have no candidates and a redacted text that is null or empty; all columns of
    docs stay; columns of these names are replaced.
    """
    path = F.coalesce(F.col(path_col), F.lit("")) if path_col else F.lit("")
    names = list(FEATURES)

    def judged(c: Column) -> Column:
        numbers = features(c, path)
        return F.struct(c["value"].alias("value"), F.array(*[numbers[k] for k in names]).alias("x"))

    def scored(c: Column) -> Column:
        return F.struct(c["value"].alias("value"), as_column(forest, [F.get(c["x"], k) for k in range(len(names))]).alias("score"))

    found = F.transform(F.transform(candidates(F.col("text")), judged), scored)
    out = docs.withColumn("findings", found).withColumn("n_candidates", F.size("findings").cast("long"))
    out = out.withColumn("findings", F.filter("findings", lambda f: f["score"] >= threshold))
    # longer values first: a value may lie in another
    ordered = F.array_sort(F.array_distinct(F.transform("findings", lambda f: f["value"])), lambda a, b: F.length(b) - F.length(a))
    return out.withColumn("redacted", F.when(F.size("findings") > 0, F.aggregate(ordered, F.col("text"), lambda a, v: F.replace(a, v, F.lit("[secret]")))).otherwise(F.col("text")))


def op5_secret_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every whole text of documents."""
    found = scan(common.table(spark, sf_dir, "documents").select("doc_id", "text"), train(spark))
    return found.select("doc_id", "n_candidates", F.size("findings").cast("long").alias("n_findings"), F.coalesce(F.array_max(F.transform("findings", lambda f: f["score"])), F.lit(0.0)).alias("score"), F.sha2(F.coalesce("redacted", F.lit("")), 256).alias("redacted_sha256"))
