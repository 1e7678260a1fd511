"""Secret scans whose false positives a random forest removes, in DataFrame functions only.

Runs of secret-like characters and values assigned to password-like names are the
candidates. Their length, character transitions, variety, dictionary coverage,
path traits and neighbouring words are the features; a forest trained from
labelled findings, held as CASE expressions, gives the share of trees that call a
candidate a secret. Everything happens within a document's row: nothing shuffles.

Null and empty texts have no candidates. A value is judged wherever it stands; it is
masked in the whole text if it is a secret at one place. Rows are independent, so repeats and ties don't matter.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from ..sources.tables import table

#: Shortest candidate, and shortest value of a password-like name.
LEAST, LEAST_ASSIGNED = 14, 6
RUN = rf"[A-Za-z0-9_+/=.~@-]{{{LEAST},}}+"
ASSIGNED = rf"(?i)(?:passw(?:or)?d|passwd|pwd|secret|api[_-]?key|access[_-]?key)[\"']?\s{{0,3}}[:=]\s{{0,3}}[\"']?([^\s\"'<>]{{{LEAST_ASSIGNED},}}+)"
#: Characters before and after a candidate that count as its neighbourhood.
AROUND = 40
#: Labelled findings to learn from, at most.
MOST_FINDINGS = 4000
MASK = "<SECRET>"
DICTIONARY = "access account admin agent alpha android apache application archive article assets backup beta build cache client cloud commit common config content core data database debug default demo docs document domain download driver dummy email engine error example fake file final form format gateway guide handler home host image index input internal java key language library linux local login mail main manager master message method model module name network node number object option order output package page param password path placeholder plugin private process product profile project public query random release report request response root sample schema script search secret section server service session setting simple source spring static status storage string style system table target template test text thread time token tools type update upload user util value version video view web window word work your http https www com org net html json yaml the and for with from this that have not are was has"
WORDS = "(?:" + "|".join(sorted((w for w in DICTIONARY.split() if len(w) >= 3), key=lambda w: (-len(w), w))) + ")"
KEYWORD = r"(?i)(?:token|secret|passw|pwd|api[_ -]?key|access[_ -]?key|private[_ -]?key|auth|bearer|credential|signing)[a-z_]*[\"']?[^a-z0-9]*$"
HARMLESS = r"(?i)(?:sha-?\d*|md5|commit|checksum|hash|uuid|guid|digest|revision|rev|version|build|serial|isbn|order|invoice|card|phone|fingerprint|etag)[\"']?[^a-z0-9]*(?:is |of |no |number |nr )?[^a-z0-9]*$"
NAMES = ("length", "transitions", "variety", "digits", "hex", "words", "slashes", "dots", "at", "extension", "keyword", "harmless", "assigned", "quoted", "placeholder", "prefix", "url")


def features(v: Column, before: Column, after: Column) -> list[Column]:
    """The candidate's features, in the order of NAMES, as doubles."""
    n = F.length(v).cast("double")
    letters = "abcdefghijklmnopqrstuvwxyz"
    classes = F.translate(v, letters + letters.upper() + "0123456789", "a" * 26 + "A" * 26 + "0" * 10)
    share = lambda pattern: F.lit(1.0) - F.length(F.regexp_replace(v, pattern, "")) / n
    flag = lambda c: F.when(c, 1.0).otherwise(0.0)
    return [
        n,
        (F.length(F.regexp_replace(classes, r"(.)\1+", "$1")) - 1) / n,
        F.size(F.array_distinct(F.split(v, ""))) / F.least(n, F.lit(32.0)),
        share("[0-9]"),
        flag(v.rlike(r"^(?:[0-9a-f]+|[0-9A-F]+)$")),
        share(f"(?i){WORDS}"),
        F.length(F.regexp_replace(v, "[^/]", "")).cast("double"),
        F.length(F.regexp_replace(v, "[^.]", "")).cast("double"),
        flag(F.contains(v, F.lit("@"))),
        flag(v.rlike(r"\.(?:[a-z]{2,4}|[A-Z]{2,4})$")),
        flag(before.rlike(KEYWORD)),
        flag(before.rlike(HARMLESS)),
        flag(before.rlike(r"[:=]\s*[\"']?$")),
        flag(before.rlike(r"[\"']$") & after.rlike(r"^[\"']")),
        flag(v.rlike(r"(?i)example|sample|dummy|placeholder|changeme|xxxx|\*\*\*|your|test|1234|abcd")),
        flag(v.rlike(r"^(?:AKIA|ASIA|gh[pousr]_|sk_live|sk-|xox[bap]-|AIza|eyJ|glpat-)")),
        flag(before.rlike(r"(?:://|www\.|[\w/]/)\S*$")),
    ]


def let(value: Column, then: Callable[[Column], Column]) -> Column:
    """then(value), with the value computed once."""
    return F.get(F.transform(F.array(value), then), F.lit(0))


def sums(sizes: Column, each: int = 256) -> Column:
    """What stands before each of the sizes in total; in slices, so that long arrays take no square of time."""
    scan = lambda xs: F.aggregate(xs, F.array(F.lit(0)), lambda done, x: F.concat(done, F.array(F.element_at(done, -1) + x)))
    slices = F.transform(F.sequence(F.lit(0), F.floor(F.greatest(F.size(sizes) - 1, F.lit(0)) / each).cast("int")), lambda k: scan(F.slice(sizes, k * each + 1, each)))
    return let(slices, lambda xs: let(scan(F.transform(xs, lambda x: F.element_at(x, -1))), lambda base: F.flatten(F.transform(xs, lambda x, k: F.transform(F.slice(x, 1, F.size(x) - 1), lambda v: v + F.get(base, k))))))


def matches(text: Column, pattern: str, group: int = 0) -> Column:
    """array<struct<value, start>> of every match of the pattern, or of a group at its end; start from 0."""
    gaps = F.transform(F.split(text, pattern), lambda g: F.length(g))
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    own = found if group == 0 else F.regexp_extract_all(text, F.lit(pattern), F.lit(group))

    def placed(m: Column) -> Column:
        ends = F.transform(m["found"], lambda v, k: F.get(m["gaps"], k) + F.length(v))
        before = let(ends, lambda e: F.zip_with(e, sums(e), lambda size, at: at + size))
        return F.zip_with(m["own"], before, lambda v, end: F.struct(v.alias("value"), (end - F.length(v)).alias("start")))

    return let(F.struct(gaps.alias("gaps"), found.alias("found"), own.alias("own")), placed)


def candidates(text: Column) -> Column:
    """array<struct<value, start, f>>: every place (from 0) of every candidate of a text, and its features there."""
    lead = lambda v: F.length(F.regexp_extract(v, r"^[.=~/-]+(?=\w)", 0))
    runs = F.transform(matches(text, RUN), lambda p: F.struct(F.regexp_replace(p["value"], r"^[.=~/-]+(?=\w)|[.=~]+$", "").alias("value"), (p["start"] + lead(p["value"])).alias("start")))
    runs = F.filter(runs, lambda p: (F.length(p["value"]) >= LEAST) & p["value"].rlike(r"\d|[a-z][A-Z].*[a-z][A-Z]"))
    placed = F.array_distinct(F.concat(runs, matches(text, ASSIGNED, 1)))
    around = F.transform(placed, lambda p: F.struct(p["value"].alias("value"), p["start"].alias("start"), F.substring(text, F.greatest(p["start"] + 1 - AROUND, F.lit(1)), F.least(p["start"], F.lit(AROUND))).alias("before"), F.substring(text, p["start"] + 1 + F.length(p["value"]), F.lit(AROUND)).alias("after")))
    return F.transform(around, lambda p: F.struct(p["value"].alias("value"), p["start"].alias("start"), F.array(*features(p["value"], p["before"], p["after"])).alias("f")))


class Forest:
    """Trees of axis-parallel cuts, grown on bootstrap samples with random features per cut."""

    def __init__(self, x: np.ndarray, y: np.ndarray, trees: int = 15, depth: int = 6, seed: int = 11):
        self.rng = np.random.default_rng(seed)
        self.tries = max(2, int(np.ceil(np.sqrt(x.shape[1]))) + 1)
        self.trees = []
        for _ in range(trees if len(y) else 0):
            at = self.rng.integers(0, len(y), len(y))
            self.trees.append(self.grow(x[at], y[at], depth))

    def grow(self, x: np.ndarray, y: np.ndarray, depth: int):
        mean = float(y.mean())
        if depth == 0 or mean in (0.0, 1.0) or len(y) < 6:
            return mean
        best = (mean * (1 - mean) * len(y) - 1e-9, None, None)
        for f in self.rng.choice(x.shape[1], self.tries, replace=False):
            values = np.unique(x[:, f])
            if len(values) > 16:
                values = np.quantile(values, np.linspace(0, 1, 17))
            for cut in (values[1:] + values[:-1]) / 2:
                low = x[:, f] <= cut
                if 0 < (k := low.sum()) < len(y):
                    a, b = y[low].mean(), y[~low].mean()
                    if (cost := k * a * (1 - a) + (len(y) - k) * b * (1 - b)) < best[0]:
                        best = (cost, int(f), float(cut))
        _, f, cut = best
        if f is None:
            return mean
        low = x[:, f] <= cut
        return f, cut, self.grow(x[low], y[low], depth - 1), self.grow(x[~low], y[~low], depth - 1)

    def probability(self, f: Column) -> Column:
        """Mean vote of the trees on an array of features; without trees 1, so that nothing is removed."""

        def tree(node) -> Column:
            if not isinstance(node, tuple):
                return F.lit(float(node))
            at, cut, low, high = node
            return F.when(F.get(f, F.lit(at)) <= cut, tree(low)).otherwise(tree(high))

        if not self.trees:
            return F.lit(1.0)
        return reduce(lambda a, b: a + b, map(tree, self.trees)) / float(len(self.trees))


def labelled_findings(spark: SparkSession, n: int = 2400) -> DataFrame:
    """(text, secret): findings of known kinds among invented words, half of them secrets."""
    i = F.col("id")
    h = lambda k: F.sha2(F.concat_ws(":", i.cast("string"), F.lit(str(k))), 256)
    b64 = lambda k, m: F.substring(F.regexp_replace(F.base64(F.unhex(F.concat(h(k), h(k + 50)))), "[+/=]", "x"), 1, m)
    digits = lambda k, m: F.substring(F.regexp_replace(F.concat(h(k), h(k + 50)), "[a-f]", ""), 1, m)
    word = lambda k: F.element_at(F.array(*map(F.lit, DICTIONARY.split())), (F.pmod(F.xxhash64(i, F.lit(k)), F.lit(len(DICTIONARY.split()))) + 1).cast("int"))
    name = lambda *names: F.element_at(F.array(*map(F.lit, names)), (F.pmod(F.xxhash64(i, F.lit(77)), F.lit(len(names))) + 1).cast("int"))
    j = F.concat
    L = F.lit
    secret = [
        j(name("token", "secret", "api_key", "auth_token", "access_token"), L(' = "'), F.substring(h(1), 1, 40), L('"')),
        j(name("token", "api_key", "secret_key"), L(": "), F.substring(h(2), 1, 32)),
        j(name("TOKEN", "API_KEY", "SECRET"), L(' = "'), F.upper(F.substring(h(3), 1, 40)), L('"!!')),
        j(name("AWS_SECRET_ACCESS_KEY", "secret_access_key", "client_secret"), L("="), b64(4, 40)),
        j(name("password", "passwd", "pwd"), L(' = "'), b64(5, 14), L('9"')),
        j(L("Authorization: Bearer "), b64(6, 44)),
        j(name("key", "id", "export"), L(" "), name("AKIA", "ASIA"), F.upper(F.substring(h(7), 1, 16))),
        j(word(1), L(" "), name("ghp_", "sk_live", "xoxb-", "AIza"), b64(8, 36)),
        j(name("private_key", "signing_key", "credential"), L(": '"), b64(9, 43), L("'")),
        j(L("token"), name("", "###", "***"), L(' = "'), F.substring(h(10), 1, 40), L('"'), name("###", "%%%", ".")),
    ]
    harmless = [
        j(name("commit", "revision", "checksum:", "sha1"), L(" "), F.substring(h(11), 1, 40)),
        j(name("sha256:", "digest", "hash ="), L(" "), h(12)),
        j(name("uuid", "guid", "session", "request"), L(" "), F.substring(h(13), 1, 8), L("-"), F.substring(h(13), 9, 4), L("-"), F.substring(h(13), 13, 4), L("-"), F.substring(h(13), 17, 12)),
        j(L("/usr/"), word(2), L("/"), word(3), L("/x86_64-"), word(4), L(".so.2")),
        j(L("see https://www."), word(5), L(".com/2021/"), word(6), L("/"), digits(14, 8)),
        j(word(7), L("."), digits(15, 2), L("@mail"), digits(16, 1), L(".example.com")),
        j(name("card", "number", "pay", "call"), L(" "), digits(17, 16)),
        j(L("host "), digits(18, 3), L("."), digits(19, 3), L("."), digits(20, 3), L("."), digits(21, 3)),
        j(name("token", "password", "api_key", "secret"), L(' = "'), name("your_token_here_123", "example_password1", "changeme-please-00", "xxxxxxxxxxxxxxxx", "dummy-test-value-1"), L('"')),
        j(L("get"), F.initcap(word(8)), F.initcap(word(9)), L("2"), F.initcap(word(10)), L("List")),
        j(L("release-"), digits(22, 1), L("."), digits(23, 2), L(".3-"), word(11), L(".4")),
        j(L("key = "), word(12), L("."), word(13), L("."), word(14), L("_1")),
        j(word(15), L("_"), word(16), L("_"), digits(24, 4), L("_"), word(17)),
        j(word(18), L(" | "), digits(25, 14), L(" | ")),
    ]
    pick = lambda options: F.element_at(F.array(*options), (F.pmod(F.floor(i / 2), F.lit(len(options))) + 1).cast("int"))
    plain = j(L("the "), word(30), L(" of "), word(31), L(" "))
    rows = spark.range(0, n, 1, 4)
    return rows.select(j(plain, F.when(i % 2 == 0, pick(secret)).otherwise(pick(harmless)), L(" and "), word(32)).alias("text"), (i % 2 == 0).alias("secret"))


def fit(findings: DataFrame, text: str = "text", label: str = "secret") -> Forest:
    """A forest from labelled findings, at most MOST_FINDINGS of them chosen by hash: each text's candidates are of the row's label."""
    some = findings.orderBy(F.xxhash64(text, label), text).limit(MOST_FINDINGS)
    got = some.select(F.explode(candidates(F.col(text))).alias("c"), F.col(label).cast("double").alias("y")).select("c.f", "y").collect()
    x, y = np.array([r["f"] for r in got]).reshape(len(got), len(NAMES)), np.array([r["y"] for r in got])
    order = np.lexsort((*x.T, y))
    return Forest(x[order], y[order])


def judged(text: Column, forest: Forest) -> Column:
    """array<struct<value, start, score>> of all candidates of a text."""
    return F.transform(candidates(text), lambda c: F.struct(c["value"].alias("value"), c["start"].alias("start"), forest.probability(c["f"]).alias("score")))


def scan(docs: DataFrame, forest: Forest, *, key: str = "doc_id", text: str = "text", cut: float = 0.5) -> DataFrame:
    """(key, start, value, score, is_secret) of every candidate."""
    found = docs.select(F.col(key), F.explode(judged(F.col(text), forest)).alias("c"))
    return found.select(key, F.col("c.start").cast("long").alias("start"), F.col("c.value").alias("value"), F.col("c.score").alias("score"), (F.col("c.score") >= cut).alias("is_secret"))


def redact(docs: DataFrame, forest: Forest, *, text: str = "text", cut: float = 0.5) -> DataFrame:
    """The same rows with every secret masked in the text."""
    own = F.array_distinct(F.transform(F.filter(judged(F.col(text), forest), lambda c: c["score"] >= cut), lambda c: c["value"]))
    longest_first = F.reverse(F.array_sort(F.transform(own, lambda v: F.struct(F.length(v).alias("n"), v.alias("v")))))
    return docs.withColumn(text, F.aggregate(longest_first, F.col(text), lambda t, v: F.replace(t, v["v"], F.lit(MASK))))


def op2_forest_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(table(spark, sf_dir, "documents"), fit(labelled_findings(spark)))


QUERIES = {"op2_forest_secrets": op2_forest_secrets}
ORACLES: dict[str, str] = {}
