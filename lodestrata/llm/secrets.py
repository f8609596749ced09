"""Secret scan: regular expressions find candidates, a random forest removes false positives.

Main path native: candidates by regexp_extract_all, features and the forest as Catalyst expressions. The
forest is fitted on labelled findings: rows (before, candidate, after, label), by default a set generated
from public token shapes (true) and from look-alikes such as ids, digests of files, paths, sample keys and
long words (false). Features are length, character transitions, shares of character kinds, how often its
two-letter steps are those of the dictionary words, path marks, and the words just before it.

Keys with dots in them are found in parts of 16 characters or more. Of name=value the value is the candidate
(and the name, if long enough with a digit); a run whose parts are too short stays one candidate.

Null and empty texts have no findings. The same candidate twice in a text gives two rows (by position).
Rows of equal doc_id, and those without one, are scanned one by one. Empty tables give empty results.
"""

from __future__ import annotations

import random
import string

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import texts
from .trees import FlatTrees, forest, to_sql

_ANY, _NAME = "[A-Za-z0-9+/_=-]", "[A-Za-z0-9+/_-]"
#: a candidate: at least 16 characters of a key's alphabet with a digit among them
TOKEN = rf"(?=[A-Za-z+/_=-]*[0-9]){_ANY}{{16,}}+"
#: what stands before an assignment, if long enough itself
LEFT = rf"(?=[A-Za-z+/_-]*[0-9]){_NAME}{{16,}}+(?==+{_NAME})"
#: from the end of the match before: the gap, as short as it gets, and the next candidate. Runs of the alphabet are
#: split at up to eight '=' with something after them, where the rest is a candidate; what is before may be one as well
NEXT = rf"\G((?:=++(?={_NAME})|(?s:.*?)(?<!{_ANY})(?=[A-Za-z+/_=-]*[0-9])(?={_ANY}{{16}}))(?:(?!{LEFT}){_NAME}*+=++(?={_NAME})){{0,8}})({LEFT}|{TOKEN})"
#: cheap and necessary: of 16 characters or more with a digit, one side of the digit has at least 8
MAY_HAVE = r"[0-9][A-Za-z0-9+/_=-]{8}|[A-Za-z0-9+/_=-]{8}[0-9]"
#: fixed values: words that announce a secret
TELLING = ("token", "secret", "passwd", "password", "api_key", "apikey", "auth", "bearer", "private", "credential")
#: fixed values: frequent English two-letter steps, the dictionary of the coverage feature
STEPS = ("th", "he", "in", "er", "an", "re", "on", "at", "en", "nd", "ti", "es", "or", "te", "of", "ed", "is", "it", "al", "ar", "st", "to", "nt", "ng", "se", "ha", "as", "ou", "io", "le", "ve", "co", "me", "de", "hi", "ri", "ro", "ic", "ne", "ea", "ra", "ce")
NAMES = ("size", "digits", "uppers", "lowers", "marks", "moves", "coverage", "hexlike", "distinct", "slashes", "told", "quoted", "assigned")


def feature_columns() -> dict[str, str]:
    """Name -> SQL over (candidate, before, after)."""
    steps = "|".join(STEPS)
    told = "|".join(TELLING)
    n = "cast(length(candidate) as double)"
    count = "cast(regexp_count(candidate, '{}') as double)"
    return {
        "size": n,
        "digits": f"{count.format('[0-9]')} / {n}",
        "uppers": f"{count.format('[A-Z]')} / {n}",
        "lowers": f"{count.format('[a-z]')} / {n}",
        "marks": f"{count.format('[^A-Za-z0-9]')} / {n}",
        "moves": f"{count.format('[0-9](?=[A-Za-z])|[A-Za-z](?=[0-9])|[a-z](?=[A-Z])|[A-Z](?=[a-z])')} / {n}",
        "coverage": f"cast(regexp_count(lower(candidate), '{steps}') as double) * 2 / {n}",
        "hexlike": "case when candidate rlike '^([0-9a-f]+|[0-9A-F]+)$' then 1D else 0D end",
        "distinct": f"cast(size(array_distinct(split(candidate, ''))) as double) / {n}",
        "slashes": f"{count.format('[/]')}",
        "told": f"case when lower(before) rlike '({told})[^a-z]*$' then 1D else 0D end",
        "quoted": "case when before rlike '[\\\\x22\\\\x27]$' and after rlike '^[\\\\x22\\\\x27]' then 1D else 0D end",
        "assigned": "case when before rlike '[=:] *[\\\\x22\\\\x27]?$' then 1D else 0D end",
    }


def labelled_findings(seed: int = 5, n: int = 1500) -> list[tuple[str, str, str, int]]:
    """(before, candidate, after, label), generated: secrets in assignments, and look-alikes that are not."""
    rng = random.Random(seed)
    pick = lambda letters, k: "".join(rng.choice(letters) for _ in range(k))
    word = lambda: "".join(rng.choice(STEPS) for _ in range(rng.randint(2, 4)))
    hexes, base64, out = "0123456789abcdef", string.ascii_letters + string.digits + "+/", []
    for _ in range(n):
        name = rng.choice(TELLING)
        name = rng.choice((name, name.upper(), f"my_{name}"))
        mark, quote = rng.choice((" = ", "=", ": ")), rng.choice(('"', "'", ""))
        value = rng.choice((
            lambda: pick(hexes, rng.choice((32, 40, 64))), lambda: pick(hexes.upper(), 40), lambda: "AKIA" + pick(string.ascii_uppercase + string.digits, 16),
            lambda: "ghp_" + pick(string.ascii_letters + string.digits, 36), lambda: "sk_live_" + pick(string.ascii_letters + string.digits, 24), lambda: pick(base64, rng.randint(24, 48)),
            lambda: f"SG.{pick(string.ascii_letters + string.digits, 22)}.{pick(string.ascii_letters + string.digits, 43)}",
        ))()
        out.append((f"{word()} {name}{mark}{quote}", value, f"{quote} {word()}", 1))
        kind = rng.randrange(8)
        if kind == 0:  # ids and phone or card numbers
            row = (f"{word()} {word()} ", pick(string.digits, rng.choice((16, 19, 20))), f" {word()}")
        elif kind == 1:  # digests of files, commits
            row = (f"{rng.choice(('commit', 'sha256', 'md5', 'checksum', 'etag'))} ", pick(hexes, rng.choice((32, 40, 64))), " ")
        elif kind == 2:  # paths, files named by digest
            row = (f"{word()} ", rng.choice(("/".join([word(), word() + pick(string.digits, 2), word(), word()]), f"{word()}.{pick(hexes, 20)}.js")), " ")
        elif kind == 3:  # names with numbers
            row = (f"{word()} ", "-".join([word(), word(), pick(string.digits, 2), word()]), f" {word()}")
        elif kind == 4:  # sample values
            name = rng.choice(TELLING)
            row = (f"{name}{mark}{quote}", rng.choice(("your_token_here_123", "xxxxxxxxxxxxxxxx1", "0000000000000000", "1234567890123456", "example_key_000001", "changeme_changeme1")), quote)
        elif kind == 5:  # uuids
            row = (f"{rng.choice(('id', 'uuid', 'request'))} ", "-".join(pick(hexes, k) for k in (8, 4, 4, 4, 12)), " ")
        elif kind == 6:  # times and versions
            row = (f"{rng.choice(('at', 'since', 'version'))} ", f"20{pick(string.digits, 2)}-{pick('01', 2)}-{pick('012', 2)}T{pick('012', 2)}_{pick('012345', 4)}", " ")
        else:  # words run together
            row = (f"{word()} ", word() + word() + word().upper() + pick(string.digits, 1) + word(), f" {word()}")
        out.append((*row, 0))
    return out


def fit(spark: SparkSession, findings: list[tuple[str, str, str, int]] | None = None) -> FlatTrees:
    """The forest over at most a few thousand labelled findings, as candidates() cuts them; the same SQL makes their features.

    What is cut from a finding, also in parts, has its label; what is no candidate in its text can't be scanned and is left out.
    """
    findings = labelled_findings() if findings is None else findings
    docs = spark.createDataFrame([(k, before + value + after) for k, (before, value, after, _) in enumerate(findings)], "doc_id bigint, text string")
    got = candidates(docs).selectExpr("doc_id", "nth", "candidate", *(f"{sql} as {name}" for name, sql in feature_columns().items())).orderBy("doc_id", "nth").collect()
    got = [{**r.asDict(), "label": findings[r["doc_id"]][3]} for r in got if r["candidate"] in findings[r["doc_id"]][1]]
    return forest(np.array([[r[name] for name in NAMES] for r in got], float), np.array([r["label"] for r in got], float))


def candidates(docs: DataFrame) -> DataFrame:
    """(doc_id, nth, candidate, before, after): nth counts the candidates of a text; before and after are the 24 and 4 characters around it.

    Matches follow each other without gaps, each from the end of the one before to the end of the next token,
    so close tokens do not swallow each other. A match has at least 16 characters: two matches and the gap hold the 24.
    """
    found = texts(docs).where(F.col("text").rlike(MAY_HAVE))
    for name, group in (("gap", 1), ("token", 2)):
        found = found.withColumn(f"{name}s", F.expr(f"regexp_extract_all(text, r\"{NEXT}\", {group})"))
    # what follows the last token
    found = found.where(F.size("tokens") > 0).withColumn("rest", F.expr("substring(text, 1 + aggregate(gaps, 0, (n, x) -> n + length(x)) + aggregate(tokens, 0, (n, x) -> n + length(x)), 4)"))
    whole = "coalesce(right(get(gaps, i - {0}), 24), ''), coalesce(right(get(tokens, i - {0}), 24), '')"
    rows = f"""transform(tokens, (x, i) -> struct(x as candidate,
        right(concat({whole.format(2)}, {whole.format(1)}, right(gaps[i], 24)), 24) as before,
        left(concat(coalesce(left(get(gaps, i + 1), 4), rest), coalesce(left(get(tokens, i + 1), 4), '')), 4) as after))"""
    rows = found.select("doc_id", F.posexplode(F.expr(rows)).alias("nth", "row"))
    return rows.select("doc_id", "nth", "row.candidate", "row.before", "row.after")


def scan(docs: DataFrame, model: FlatTrees | None = None, threshold: float = 0.5) -> DataFrame:
    """(doc_id, nth, candidate, before, score, is_secret): all candidates with the forest's share of votes."""
    model = model or fit(docs.sparkSession)
    rows = candidates(docs).selectExpr("doc_id", "nth", "candidate", "before", *(f"{sql} as f_{name}" for name, sql in feature_columns().items()))
    columns = [f"f_{name}" for name in NAMES]
    votes = [F.expr(sql) for sql in to_sql(model, columns)]
    score = F.aggregate(F.array(*votes), F.lit(0.0), lambda a, x: a + x) + F.lit(model.base)
    return rows.withColumn("score", score).drop(*columns).withColumn("is_secret", F.col("score") >= threshold)


def digest(docs: DataFrame) -> DataFrame:
    """Per document with candidates: how many there are and which are kept as secrets."""
    found = scan(docs)
    return found.select("doc_id", F.col("nth").cast("bigint").alias("nth"), "candidate", F.round("score", 6).alias("score"), "is_secret")
