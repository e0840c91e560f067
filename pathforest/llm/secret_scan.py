"""Secret scan: candidate strings by shape, false positives removed by a random forest.

Candidates are runs of at least 16 token characters anywhere, whole values of any length and
punctuation where an assignment or a naming word precedes, and passwords of URLs. Twenty-one features describe each:
its length, class transitions, dictionary coverage, path shape and the words before and after it.
The forest is fitted on labelled findings and compiled into one SQL expression, so
scanning and redaction are a narrow projection of built-in functions: no shuffle,
no Python on the executors.

The labelled findings are spelled by :func:`labelled_findings` from public token
shapes, as none come with the tables; ``fit_forest`` takes any others.
"""

from __future__ import annotations

import random
import string
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A candidate without context: at least this many token characters.
CANDIDATE = r"[A-Za-z0-9+/_.~\-]{16,}={0,2}"
#: Values with context: quoted ones reach to the quote, bare ones to the end of the word less closing marks.
_QUOTED, _BARE = r"""(?=[^"'`]*[\p{L}\p{N}])([^"'`]+)""", r"""(?=\S*[\p{L}\p{N}])([^\s"'`=:][^\s"'`]*(?<![,;.)\]}>])|[^\s"'`=:,;.)\]}>])"""
ASSIGNED_QUOTED, ASSIGNED_BARE = r"""[=:]["'`]""" + _QUOTED, f"(?<=[=:])(?={_BARE})"
IN_URL = r"://[^\s:/@]*:([^\s/@]+)@"
WORD_QUOTED, WORD_BARE = r"""^[(\[{<]*["'`]""" + _QUOTED, r"^[(\[{<]*" + _BARE
#: Findings that the forest is fitted on, and its shape.
FINDINGS, TREES, DEPTH, SEED = 3200, 21, 8, 7
REDACTED = "[SECRET]"

# Words that name credentials, words that name digests, and common words and word parts.
KEY_WORDS = "token|secret|key|passw|passwd|pwd|auth|credential|bearer|apikey|access|private"
DIGEST_WORDS = "commit|sha|md5|checksum|digest|hash|uuid|revision|etag|fingerprint|integrity|build"
# Prefixes that services publish for the tokens they issue.
TOKEN_PREFIXES = "ghp_|gho_|ghs_|github_pat_|glpat-|sk_live_|rk_live_|xox[bp]-|AKIA|ASIA|AIza|npm_|pypi-|shpat_|SG\\.|eyJ"
DICTIONARY = (
    "about after again also back because been before between build cache call check class client code config content "
    "copy core count create data date default delete document down each element error event example field file filter "
    "find first from function general group have here html image import index info input into item just know like line "
    "link list load local long make manager many message method model module most name need network node number object "
    "only open option other output over package page parameter part path people point process project public query read "
    "request response result return right root same search section server service should some source start state string "
    "such system table test text than that their them then there these they this time type under update user util "
    "value version view want well what when where which while will with word work world would write year your "
    "able ation ing tion ment ness ance ence ious less ful the and for ver ter eur eau sch ung lich keit heit "
    "ein der die das und ent con que los las des les dad cion mente aux ier ous oui ent tre"
).split()

FEATURES = (
    "length transitions digits capitals vowels dictionary hexadecimal path extension key_near assigned quoted "
    "digest_near distinct letter_run separators symbols key_after digest_after issued in_url"
).split()


def _ratio(candidate: Column, pattern: str) -> Column:
    """Share of characters that match ``pattern`` (a class)."""
    kept = F.regexp_replace(candidate, pattern, "")
    return F.lit(1.0) - F.length(kept) / F.length(candidate)


def _classes(candidate: Column) -> Column:
    lower, upper, digits = string.ascii_lowercase, string.ascii_uppercase, string.digits
    return F.translate(candidate, lower + upper + digits + "+/_.~-=", "a" * 26 + "A" * 26 + "0" * 10 + "." * 7)


def _features(found: Column) -> Column:
    """Array of doubles, in the order of ``FEATURES``, of a struct with secret, before, after, near and follow."""
    c, near, follow = found["secret"], F.lower(found["near"]), F.lower(found["follow"])
    small, size = F.lower(c), F.length(c)
    flag = lambda x: F.coalesce(x, F.lit(False)).cast("double")
    runs = F.transform(F.regexp_extract_all(small, F.lit("[a-z]+"), F.lit(0)), lambda x: F.length(x))
    values = (
        F.least(size, F.lit(200)).cast("double"),
        (F.length(F.regexp_replace(_classes(c), r"(.)\1+", "$1")) - 1) / size,
        _ratio(c, "[0-9]"),
        _ratio(c, "[A-Z]"),
        _ratio(small, "[aeiou]"),
        _ratio(small, "|".join(sorted(DICTIONARY, key=lambda w: (-len(w), w)))),
        flag(c.rlike("^[0-9a-f]+$") | c.rlike("^[0-9A-F]+$")),
        _ratio(c, "[/.]"),
        flag(c.rlike(r"\.[a-z]{1,5}$")),
        flag(near.rlike(KEY_WORDS)),
        flag(near.rlike(r"[=:]\s*[\"'`]?$")),
        flag(found["before"].rlike("[\"'`]$") & found["after"].rlike("^[\"'`]")),
        flag(near.rlike(DIGEST_WORDS)),
        F.size(F.array_distinct(F.split(c, ""))) / size,
        F.coalesce(F.array_max(runs), F.lit(0)) / size,
        _ratio(c, r"[_.~\-]"),
        _ratio(c, r"[^\p{L}\p{N}+/_.~=\-]"),
        flag(follow.rlike(rf"({KEY_WORDS})[a-z_]*\b(?!\W*[=:])")),  # not one that names what follows it
        flag(follow.rlike(DIGEST_WORDS)),
        flag(c.rlike(f"^({TOKEN_PREFIXES})")),
        flag(found["before"].rlike("://[^/@]*:$") & found["after"].rlike("^@")),
    )
    return F.array(*[v.cast("double") for v in values])


def candidates(text: Column) -> Column:
    """Array of ``struct<secret, before, after, near, follow, at>``, in text order; empty for texts without any.

    ``near`` is the two words before and what precedes the candidate in its own word, ``follow`` what comes after it there and
    the four words after; ``at`` is the place of its word. A value that is also a run of 16 token characters counts once.
    """
    empty = F.array().cast("array<struct<secret:string,before:string,after:string,near:string,follow:string,at:int>>")
    words = F.split(text, r"\s+")
    led = lambda words, i: F.concat_ws(" ", F.get(words, i - 2), F.get(words, i - 1))
    assigned, named, inside = r"[=:][\"'`]?$", f"(?i){KEY_WORDS}", r"[=:]."

    def wanted(words: Column, i: Column) -> Column:
        word = F.get(words, i)
        return (F.length(word) >= 16) | word.rlike(inside) | F.coalesce(F.get(words, i - 1).rlike(assigned), F.lit(False)) | led(words, i).rlike(named)

    def values(words: Column, i: Column) -> Column:
        word = F.get(words, i)
        whole = F.coalesce(F.nullif(F.regexp_extract(word, WORD_QUOTED, 1), F.lit("")), F.regexp_extract(word, WORD_BARE, 1))
        alone = F.coalesce(F.get(words, i - 1).rlike(assigned), F.lit(False)) | (led(words, i).rlike(named) & ~word.rlike(inside))
        in_word = F.concat(F.regexp_extract_all(word, F.lit(ASSIGNED_QUOTED), F.lit(1)), F.regexp_extract_all(word, F.lit(ASSIGNED_BARE), F.lit(1)))
        in_url = F.regexp_extract_all(word, F.lit(IN_URL), F.lit(1))
        return F.array_distinct(F.filter(F.concat(F.array(F.when(alone, whole).otherwise(F.lit(""))), in_word, in_url), lambda v: v != ""))

    def of_word(words: Column, i: Column) -> Column:
        word = F.get(words, i)

        def context(secret: Column) -> Column:
            before, after = (F.call_function("substring_index", word, secret, F.lit(side)) for side in (1, -1))
            near = F.concat_ws(" ", F.get(words, i - 2), F.get(words, i - 1), before)
            follow = F.concat_ws(" ", after, F.get(words, i + 1), F.get(words, i + 2), F.get(words, i + 3), F.get(words, i + 4))
            return F.struct(secret.alias("secret"), before.alias("before"), after.alias("after"), near.alias("near"), follow.alias("follow"), i.cast("int").alias("at"))

        runs = F.regexp_extract_all(word, F.lit(CANDIDATE), F.lit(0))
        return F.transform(F.concat(runs, F.array_except(values(words, i), runs)), context)

    # the words are bound once, as a lambda variable, and only for texts with a candidate
    whole = F.flatten(
        F.flatten(
            F.transform(
                F.array(words),
                lambda ws: F.transform(F.filter(F.sequence(F.lit(0), F.size(ws) - 1), lambda i: wanted(ws, i)), lambda i: of_word(ws, i)),
            )
        )
    )
    return F.when(text.rlike(f"{CANDIDATE}|[=:]|(?i:{KEY_WORDS})"), whole).otherwise(empty)


@dataclass(frozen=True)
class Tree:
    """A leaf holds a share of secrets; an inner node sends values up to ``at`` to the left."""

    share: float
    feature: int = -1
    at: float = 0.0
    left: Tree | None = None
    right: Tree | None = None

    def sql(self, features: str) -> str:
        if self.feature < 0:
            return f"{self.share:.6f}D"
        return f"if({features}[{self.feature}] <= {self.at!r}D, {self.left.sql(features)}, {self.right.sql(features)})"

    def predict(self, x: np.ndarray) -> float:
        return self.share if self.feature < 0 else (self.left if x[self.feature] <= self.at else self.right).predict(x)


def _grow(x: np.ndarray, y: np.ndarray, depth: int, rng: np.random.Generator, least: int = 4) -> Tree:
    share = float(y.mean())
    if depth == 0 or len(y) < 2 * least or share in (0.0, 1.0):
        return Tree(share)
    best = (share * (1 - share) * len(y) - 1e-9, -1, 0.0)
    for k in rng.choice(x.shape[1], size=max(1, round(x.shape[1] ** 0.5)), replace=False):
        order = np.argsort(x[:, k], kind="stable")
        values, hits = x[order, k], np.cumsum(y[order])
        n = np.arange(1, len(y) + 1)
        left = hits * (n - hits) / n
        rest, right_n = hits[-1] - hits, len(y) - n
        right = np.divide(rest * (right_n - rest), right_n, out=np.zeros(len(y)), where=right_n > 0)
        cost = np.where((np.diff(values, append=values[-1]) > 0) & (n >= least) & (right_n >= least), left + right, np.inf)
        i = int(np.argmin(cost))
        if cost[i] < best[0]:
            best = (float(cost[i]), int(k), float((values[i] + values[i + 1]) / 2))
    _, k, at = best
    if k < 0:
        return Tree(share)
    low = x[:, k] <= at
    return Tree(share, k, at, _grow(x[low], y[low], depth - 1, rng, least), _grow(x[~low], y[~low], depth - 1, rng, least))


def fit_forest(x: np.ndarray, y: np.ndarray, trees: int = TREES, depth: int = DEPTH, seed: int = SEED) -> list[Tree]:
    """Bootstrap samples, a random root of the features at each split, Gini impurity."""
    rng = np.random.default_rng(seed)
    y = y.astype(np.float64)
    draws = (rng.integers(0, len(y), len(y)) for _ in range(trees))
    return [_grow(x[i], y[i], depth, rng) for i in draws]


def labelled_findings(n: int = FINDINGS, seed: int = SEED) -> list[tuple[str, int, str]]:
    """``n`` short texts, whether one candidate of theirs is a secret, and that secret."""
    rng = random.Random(seed)
    pick = rng.choice
    some = lambda alphabet, low, high: "".join(pick(alphabet) for _ in range(rng.randint(low, high)))
    hexa, alnum = "0123456789abcdef", string.ascii_letters + string.digits
    syllables = "an en er th ha in re on st nt ou es ti ed tion le de se me ma ro ka lu que sch ein ung ver ment eau".split()
    word = lambda low=2, high=4: "".join(pick(syllables) for _ in range(rng.randint(low, high)))
    common = lambda: pick([w for w in DICTIONARY if len(w) > 3])
    names = "token secret api_key apikey password access_token auth_token client_secret private_key passwd SECRET_KEY".split()

    def password() -> str:
        shapes = (
            lambda: some(alnum, 7, 15),
            lambda: some(alnum + "!@#$%^&*?+-_", 8, 20),
            lambda: pick((word(1, 3), word(1, 3).capitalize(), common())) + some(string.digits, 1, 4) + pick("!@#$%&*?") + some(alnum, 0, 4),
            lambda: pick((word(1, 3), common())) + some(string.digits, 1, 4) + pick("!@#$%&*?") + some(string.ascii_lowercase + string.digits, 1, 4),
            lambda: word(1, 2).capitalize() + some(string.digits, 1, 3) + word(1, 2) + some(string.digits, 1, 3),
            lambda: pick("!@#$%").join((some(alnum, 3, 6), some(alnum, 3, 6), some(alnum, 2, 5))),
            lambda: word(2, 3) + some(string.digits, 2, 4),
        )
        made = pick(shapes)()
        while not (any(c.isdigit() for c in made) and any(c.isalpha() for c in made) and made[0].isalnum() and len(made) > 5):
            made = pick(shapes)()
        return made

    def secret() -> str:
        return pick(
            (
                lambda: some(hexa, 32, 32),
                lambda: some(hexa, 40, 40),
                lambda: some(hexa, 40, 64),
                lambda: some(hexa, 16, 32),
                lambda: some(alnum, 20, 48),
                lambda: some(alnum + "+/", 38, 44) + "=",
                lambda: pick(("live_", "key-", "tok_", "pat_")) + some(alnum, 24, 36),
                lambda: some(alnum, 20, 30) + "." + some(alnum, 20, 40) + "." + some(alnum + "_-", 20, 40),
                lambda: some(string.ascii_uppercase + string.digits, 16, 24),
            )
        )()

    def issued() -> str:
        return pick(
            (
                lambda: pick(("ghp_", "gho_", "ghs_")) + some(alnum, 36, 36),
                lambda: "glpat-" + some(alnum + "-_", 20, 20),
                lambda: pick(("sk_live_", "rk_live_")) + some(alnum, 24, 32),
                lambda: pick(("AKIA", "ASIA")) + some(string.ascii_uppercase + "234567", 16, 16),
                lambda: "AIza" + some(alnum + "-_", 35, 35),
                lambda: "npm_" + some(alnum, 36, 36),
                lambda: f"xoxb-{some(string.digits, 11, 12)}-{some(string.digits, 11, 12)}-{some(alnum, 24, 24)}",
                lambda: f"eyJ{some(alnum, 17, 30)}.eyJ{some(alnum, 20, 60)}.{some(alnum + '-_', 30, 43)}",
            )
        )()

    def positive() -> tuple[str, str]:
        kind = rng.random()
        if kind < 0.15:
            s = issued()
            return s, pick((s, f"{word()} {s}", f"{s},", f'"{s}"', f"{word()}: {s}"))
        if kind < 0.25:
            s = pick((password, lambda: some(alnum, 8, 24)))().replace("@", "!")
            scheme = pick(("postgres", "postgresql", "mysql", "redis", "mongodb", "amqp", "https", "ftp"))
            return s, f"{pick(('', '', 'url=', 'DATABASE_URL='))}{scheme}://{word(1, 2)}:{s}@{word()}{pick(('', '.internal', '.com'))}{pick(('', ':5432', ':6379'))}/{word(1, 2)}"
        s, q = pick((secret, password))(), pick(("\"", "'", ""))
        return s, pick(
            (
                lambda: f'{pick(names)} = "{s}"',
                lambda: f"{pick(names)} = {q}{s}{q}",
                lambda: f"{pick(names)}={q}{s}{q}",
                lambda: f"{pick(names)}: {q}{s}{q}",
                lambda: f'{{"{pick(names)}":"{s}"}}',
                lambda: f"Authorization: Bearer {s}",
                lambda: f"{pick(names)} {pick(('', '', 'is ', 'was '))}{q}{s}{q}",
                lambda: f"{pick(names).upper()} = {q}{s}{q}",
                lambda: f"--{pick(names)} {s}",
                lambda: f"{s} {pick(('is', 'was', '#', 'as'))} {pick(('the', 'our', 'my'))} {pick(names)}",
                lambda: f"{s} {pick(('is', 'as', 'for'))} {pick(('the', 'our', 'an'))} {pick(('access', 'api', 'private', 'secret', 'service'))} {pick(('key', 'token', 'password'))}",
                lambda: f"{s} ({pick(names)})",
            )
        )()

    def negative() -> str:
        key = pick(names)
        return pick(
            (
                lambda: word(7, 11),
                lambda: word(7, 11).capitalize() + pick((",", ".", "!", "")),
                lambda: word(7, 11).upper() + pick(("", ".", "!")),
                lambda: "".join(common().capitalize() for _ in range(rng.randint(3, 5))),
                lambda: "_".join(common() for _ in range(rng.randint(3, 5))),
                lambda: "-".join(common() for _ in range(rng.randint(3, 5))),
                lambda: "/" + "/".join(common() for _ in range(rng.randint(3, 5))) + pick((".py", ".txt", ".html", "")),
                lambda: f"https://www.{word()}.com/" + "/".join(common() for _ in range(2)) + ".html",
                lambda: f"{pick(('commit', 'sha256', 'sha1:', 'md5sum', 'checksum =', 'digest:', 'revision', 'etag ='))} {some(hexa, 32, 64)}",
                lambda: f"{some(hexa, 40, 64)} {pick(('is', 'was', '#', 'as'))} {pick(('the', 'our', 'that'))} {pick(('commit', 'checksum', 'sha256 digest', 'revision', 'file', 'fingerprint'))}",
                lambda: f"{pick(('git', 'see', 'at', 'blob', 'object'))} {some(hexa, 40, 40)}",
                lambda: f"{pick(('http', 'https', 'ftp'))}://{word()}.com:{rng.randint(80, 9999)}/{common()}/{word()}",
                lambda: f"uuid {some(hexa, 8, 8)}-{some(hexa, 4, 4)}-{some(hexa, 4, 4)}-{some(hexa, 4, 4)}-{some(hexa, 12, 12)}",
                lambda: some(string.digits, 16, 20),
                lambda: pick(("-", "=", "_", ".", "*")) * rng.randint(18, 60),
                lambda: f'{key} = "your_{common()}_{common()}_here"',
                lambda: f'{key} = "{"x" * rng.randint(16, 40)}"',
                lambda: f"{key} = get_{common()}_{common()}_{common()}",
                lambda: f"{key} = /{common()}/{common()}/{common()}.pem",
                lambda: f"{pick(('key', 'access', 'the token', 'secret'))} {word(7, 11)}",
                lambda: f"{word()}.{word()}@{word()}.example.com",
                lambda: f"version {'.'.join(some(string.digits, 2, 4) for _ in range(5))}",
                lambda: some(string.digits, 4, 4) + "-" + some(string.digits, 8, 8) + "-" + some(string.digits, 4, 8),
                lambda: f"{key}{pick((' = ', '=', ': ', ' '))}{pick(('None', 'null', 'true', 'False', 'str', 'self', '""', 'TODO', common(), word(1, 3)))}",
                lambda: f'{key}{pick((" = ", "=", ": "))}"{pick((common(), word(1, 3), "xxxx", "changeme", "****", "<" + common() + ">"))}"',
                lambda: f"{key}{pick((' = ', '=', ': ', ' '))}{pick((common(), 'os', 'self', 'config'))}.{common()}{pick(('', '()', '[0]', '.' + common()))}",
                lambda: f"{key}{pick((' = ', '=', ': ', ' '))}{pick((some(string.digits, 1, 5), '$' + common().upper(), '${' + common() + '}', '%s', '{' + common() + '}'))}",
                lambda: f"{pick(('the', 'a', 'no'))} {pick(('key', 'author', 'access', 'keyboard', 'monkeys', 'secret', 'password', 'tokens'))} {word(1, 4)} {word(1, 4)}{pick((',', '.', '!', '?', ''))}",
                lambda: f"{pick(('key', 'author', 'access', 'token'))} {pick(('in', 'at', 'of', 'since', ''))} {pick((some(string.digits, 1, 4), f'{rng.randint(0, 23)}:{rng.randint(10, 59)}'))}",
                lambda: f"{word()}{pick((' = ', '=', ': ', ':'))}{pick((word(1, 4), common(), some(string.digits, 1, 9), word(1, 3) + some(string.digits, 1, 3), word(1, 2) + '!'))}",
                lambda: f"{word(1, 2)}{pick((' = ', '=', ': '))}{pick((chr(34), ''))}{some(alnum, 1, 12)}",
                lambda: f"{rng.randint(0, 23)}:{rng.randint(10, 59)}:{rng.randint(10, 59)}",
            )
        )()

    def finding(label: int) -> tuple[str, int, str]:
        held, text = positive() if label else ("", negative())
        return f"{word()} {word()} {text} {word()}{pick(('', '', '', f' and {pick(names)} = '))}", label, held

    return [finding(i % 2) for i in range(n)]


def training_features(spark: SparkSession, findings: list[tuple]) -> tuple[np.ndarray, np.ndarray]:
    """Features by the same expressions as at scan time; ``findings`` is the bounded, labelled sample.

    A finding is a text and a label of its candidates, or also the one candidate that the label is of; others are no secrets.
    """
    rows = [(*f, None)[:3] for f in findings]
    each = spark.createDataFrame(rows, "text string, label int, held string").select("label", "held", F.explode(candidates(F.col("text"))).alias("found"))
    label = F.when(F.col("held").isNull() | (F.col("held") == F.col("found")["secret"]), F.col("label")).otherwise(F.lit(0))
    got = each.select(label.alias("label"), _features(F.col("found")).alias("f")).collect()
    return np.array([r.f for r in got]), np.array([r.label for r in got])


_fitted: dict[tuple, list[Tree]] = {}


def default_forest(spark: SparkSession) -> list[Tree]:
    """The forest of the built-in findings, fitted once a driver process."""
    key = (FINDINGS, TREES, DEPTH, SEED)
    if key not in _fitted:
        _fitted[key] = fit_forest(*training_features(spark, labelled_findings()))
    return _fitted[key]


def with_secrets(docs: DataFrame, forest: list[Tree], text_col: str = "text", threshold: float = 0.5, as_col: str = "__secrets") -> DataFrame:
    """``docs`` with an array of ``struct<secret, probability, at, inside>`` whose forest vote reaches ``threshold``.

    ``at`` is the place of its word and ``inside`` the characters before it in the word. An input column named like the
    result is replaced.
    """
    seen = F.transform(
        candidates(F.col(text_col)),
        lambda c: F.struct(c["secret"].alias("secret"), c["at"].alias("at"), F.length(c["before"]).alias("inside"), _features(c).alias("f")),
    )
    votes = " + ".join(t.sql("x.f") for t in forest)
    scored = f"transform(__seen, x -> struct(x.secret AS secret, ({votes}) / {len(forest)}D AS probability, x.at AS at, x.inside AS inside))"
    kept = F.filter(F.expr(scored), lambda s: s["probability"] >= threshold)
    return docs.withColumn("__seen", seen).withColumn(as_col, kept).drop("__seen")


def find_secrets(docs: DataFrame, forest: list[Tree] | None = None, id_col: str = "doc_id", text_col: str = "text", threshold: float = 0.5) -> DataFrame:
    """One row for each distinct secret of a document: ``id_col, secret, start, length, probability, occurrences``.

    ``start`` counts code points from 0 to the first occurrence that the forest accepts; ``probability`` is the
    highest of the occurrences. Null and empty texts have no findings; texts are
    scanned whole, whatever their length; repeated rows and ids give repeated findings; other columns are not read.
    """
    forest = forest or default_forest(docs.sparkSession)
    rows = with_secrets(docs.select(id_col, text_col), forest, text_col, threshold).where(F.size("__secrets") > 0)
    each = rows.select("*", F.explode(F.array_distinct(F.transform("__secrets", lambda s: s["secret"]))).alias("secret"))
    mine = F.filter("__secrets", lambda s: s["secret"] == F.col("secret"))
    first = F.array_min(F.transform(mine, lambda s: F.struct(s["at"].alias("at"), s["inside"].alias("inside"))))
    pieces = F.split(text_col, r"(?<=\s)(?=\S)")  # words with the white space after them
    return each.select(
        id_col,
        "secret",
        (F.length(F.array_join(F.slice(pieces, F.lit(1), first["at"]), "")) + first["inside"]).alias("start"),
        F.length("secret").alias("length"),
        F.array_max(F.transform(mine, lambda s: s["probability"])).alias("probability"),
        F.size(mine).alias("occurrences"),
    )


def redact(docs: DataFrame, forest: list[Tree] | None = None, text_col: str = "text", threshold: float = 0.5, mark: str = REDACTED) -> DataFrame:
    """``docs`` with every found secret replaced by ``mark`` wherever it stands; columns and rows stay.

    Longer secrets go first, so that a secret inside another can't split it.
    """
    forest = forest or default_forest(docs.sparkSession)
    marked = with_secrets(docs, forest, text_col, threshold)
    longest_first = F.array_sort(
        F.array_distinct(F.transform("__secrets", lambda s: s["secret"])), lambda a, b: F.length(b) - F.length(a)
    )
    clean = F.aggregate(longest_first, F.col(text_col), lambda text, s: F.replace(text, s, F.lit(mark)))
    text = F.when(F.size("__secrets") > 0, clean).otherwise(F.col(text_col))
    return marked.withColumn(text_col, text).drop("__secrets")
