"""Quality rules by weak supervision: rules vote or abstain, EM estimates how far each can be trusted.

No label is read. EM's accuracies stand as they come out; rules that fail on the same texts share their weight, by the
squared correlations of their bad votes, so that one fault seen three ways does not count three times.

Null and blank texts have no words: they fail the base. Texts of any length are one row; equal rows give equal results,
one each. An empty table gives an empty result. Only the id and the text are read, so further columns clash with nothing.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from walklog.llm.common import SPACE_CHARS, cut, words_of

WINDOW = 8
#: Fixed value: characters that count as symbols.
SYMBOLS = "#*$%&|<>"
#: Frequent function words of English, German, Spanish and French; running text is full of them.
FUNCTION_WORDS = (
    "the of and to in is that for it with as was by on be at this an a or are "
    "der die das und den von zu mit ist für auf nicht ein eine sich des "
    "el la los las de que y en un una por con se para es no lo "
    "le les et du dans pour pas sur au est qui"
).split()
_BARE = r"(?<![^\x20\x09-\x0D])[^\p{L}\p{N}\x20\x09-\x0D]+(?![^\x20\x09-\x0D])"


def _repeat_words(words: str, n: str) -> tuple[dict[str, Column], Column]:
    """Steps and result: the number of words inside windows of WINDOW words that occur twice or more in one text."""
    hashes = F.transform(F.col(words), lambda w: F.xxhash64(w))
    windows = F.when(
        F.col(n) >= WINDOW,
        F.transform(F.sequence(F.lit(0), F.col(n) - WINDOW), lambda i: F.xxhash64(F.slice(F.col("_h"), i + 1, WINDOW))),
    )
    pairs = F.when(
        F.size(F.array_distinct("_win")) < F.size("_win"),
        F.sort_array(F.transform(F.col("_win"), lambda h, i: F.struct(h.alias("h"), i.alias("i")))),
    )
    same = lambda e, k: F.coalesce(F.get(F.col("_pairs"), k)["h"] == e["h"], F.lit(False))
    found = F.filter(F.col("_pairs"), lambda e, k: same(e, k - 1) | same(e, k + 1))
    spots = F.sort_array(F.transform(found, lambda e: e["i"]))
    covered = F.aggregate(
        spots,
        F.struct(F.lit(0).alias("total"), F.lit(0).alias("end")),
        lambda a, x: F.struct(
            (a["total"] + WINDOW - F.greatest(a["end"] - x, F.lit(0))).alias("total"), (x + WINDOW).alias("end")
        ),
    )["total"]
    return {"_h": hashes, "_win": windows, "_pairs": pairs}, F.coalesce(covered, F.lit(0)).cast("long")


def measures(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_unique_words, n_digits, n_lines, n_ended
    (lines that end a sentence), n_bare (words without letter or digit), n_function (function words) and base_failed.
    """
    text = F.coalesce(F.col(text_col), F.lit(""))
    bare = lambda c: F.btrim(c, F.lit(SPACE_CHARS))
    out = df.select(F.col(id_col).alias("doc_id"), text.alias("_text"))
    out = out.withColumn("_words", words_of(F.col("_text"))).withColumn("_n", F.size("_words"))
    out = out.withColumn("_lines", F.filter(F.split("_text", "\n", -1), lambda x: bare(x) != ""))
    steps, repeated = _repeat_words("_words", "_n")
    for name, step in steps.items():
        out = out.withColumn(name, step)
    out = out.select(
        "doc_id",
        F.col("_n").cast("long").alias("n_words"),
        F.length(F.translate("_text", SPACE_CHARS, "")).cast("long").alias("word_chars"),
        (F.length("_text") - F.length(F.translate("_text", SYMBOLS, ""))).cast("long").alias("n_symbols"),
        (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long").alias("n_dup_lines"),
        repeated.alias("n_repeat_words"),
        F.size(F.array_distinct("_words")).cast("long").alias("n_unique_words"),
        (F.length("_text") - F.length(F.translate("_text", "0123456789", ""))).cast("long").alias("n_digits"),
        F.size("_lines").cast("long").alias("n_lines"),
        F.size(F.filter("_lines", lambda x: F.rlike(x, F.lit(r"""[.!?"][\x20\x09-\x0D]*$""")))).cast("long").alias("n_ended"),
        F.regexp_count(F.col("_text"), F.lit(_BARE)).cast("long").alias("n_bare"),
        F.size(F.filter("_words", lambda w: F.lower(w).isin(FUNCTION_WORDS))).cast("long").alias("n_function"),
    )
    failed = (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    return out.withColumn("base_failed", failed)


def _ballot(good: Column, bad: Column) -> Column:
    return F.when(bad, 0).when(good, 1).otherwise(2)


def votes() -> dict[str, Column]:
    """One column per rule: 1 the text looks fine, 0 it doesn't, 2 the rule abstains."""
    n, c = F.greatest(F.col("n_words"), F.lit(1)), F.col
    return {
        "length": _ballot(c("n_words") >= 50, c("n_words") < 20),
        "repeats": _ballot(c("n_repeat_words") * 10 <= n, c("n_repeat_words") * 10 > 3 * n),
        "lines": _ballot(c("n_dup_lines") * 10 <= c("n_lines"), c("n_dup_lines") * 10 > 3 * c("n_lines")),
        "symbols": _ballot(c("n_symbols") * 50 <= n, c("n_symbols") * 10 > n),
        "word_length": _ballot(
            c("word_chars").between(3 * n, 9 * n), (c("word_chars") < 2 * n) | (c("word_chars") > 14 * n)
        ),
        "variety": _ballot(c("n_unique_words") * 4 >= n, c("n_unique_words") * 20 < n),
        "letters": _ballot(c("n_bare") * 50 <= n, c("n_bare") * 10 > n),
        "function_words": _ballot(c("n_function") * 10 >= n, c("n_function") * 50 < n),
        "line_ends": _ballot(c("n_ended") * 2 >= c("n_lines"), c("n_ended") * 5 < c("n_lines")),
        "digits": _ballot(c("n_digits") * 50 <= c("word_chars"), c("n_digits") * 5 > c("word_chars")),
    }


def shares(patterns: list[tuple[tuple[int, ...], int]], rules: int) -> list[float]:
    """What part of its weight each rule keeps: one over the root of the sum of squared correlations of bad votes.

    Correlations below 0 count as 0, a rule's with itself as 1.
    """
    total = max(1, sum(n for _, n in patterns))
    bad = [[0.0] * rules for _ in range(rules)]
    for p, n in patterns:
        down = [r for r, v in enumerate(p) if v == 0]
        for r in down:
            for q in down:
                bad[r][q] += n / total
    out = []
    for r in range(rules):
        own = bad[r][r] * (1 - bad[r][r])
        alike = 1.0
        for q in range(rules):
            other = bad[q][q] * (1 - bad[q][q])
            if q != r and own > 0 and other > 0:
                alike += max(0.0, (bad[r][q] - bad[r][r] * bad[q][q]) / math.sqrt(own * other)) ** 2
        out.append(alike**-0.5)
    return out


def fit_accuracies(patterns: list[tuple[tuple[int, ...], int]], rules: int, rounds: int = 60) -> dict:
    """EM over counts of voting patterns (at most 3 ** rules of them, however many documents there are).

    Returns the share of good texts and, for each rule, the log odds that its bad and its good vote add, by the smoothed
    chances of either vote given the class, times what `shares` leaves of them. Abstaining says nothing. The first guess
    of a text halves with each bad vote, so that the classes keep their meaning. No patterns (an empty table): even
    chances.
    """
    total = sum(n for _, n in patterns)
    part = shares(patterns, rules)
    guess = [0.98 * 0.5 ** sum(v == 0 for v in p) if set(p) - {2} else 0.5 for p, _ in patterns]
    model = {"good": 0.5, "weights": [(0.0, 0.0)] * rules}
    for _ in range(rounds if total else 0):
        mass = [[[1.0, 1.0], [1.0, 1.0]] for _ in range(rules)]  # by rule, class and vote
        good = 0.0
        for (p, n), g in zip(patterns, guess, strict=True):
            good += n * g
            for r, v in enumerate(p):
                if v != 2:
                    mass[r][1][v] += n * g
                    mass[r][0][v] += n * (1 - g)
        chance = lambda r, y, v: mass[r][y][v] / sum(mass[r][y])  # noqa: B023, E731
        model = {
            "good": min(1 - 1e-4, max(1e-4, (good + 1) / (total + 2))),
            "weights": [tuple(part[r] * math.log(chance(r, 1, v) / chance(r, 0, v)) for v in (0, 1)) for r in range(rules)],
        }
        guess = [posterior(model, p) for p, _ in patterns]
    return model


def posterior(model: dict, votes: tuple[int, ...]) -> float:
    odds = math.log(model["good"] / (1 - model["good"])) + sum(w[v] for w, v in zip(model["weights"], votes, strict=True) if v != 2)
    return 1 / (1 + math.exp(-max(-40.0, min(40.0, odds))))


def score_quality(measured: DataFrame, keep_from: float = 0.5) -> DataFrame:
    """measured with p_good (posterior that a text is good), kept and each rule's vote."""
    rules = votes()
    voted = cut(measured.withColumns({f"vote_{k}": v.cast("int") for k, v in rules.items()}))
    names = [f"vote_{k}" for k in rules]
    rows = voted.groupBy(*names).count().collect()  # 3 ** rules rows at most
    model = fit_accuracies(sorted((tuple(r[x] for x in names), r["count"]) for r in rows), len(rules))
    odds = F.lit(math.log(model["good"] / (1 - model["good"])))
    for name, (bad, good) in zip(names, model["weights"], strict=True):
        odds = odds + F.when(F.col(name) == 1, good).when(F.col(name) == 0, bad).otherwise(0.0)
    p = 1 / (1 + F.exp(-F.greatest(F.lit(-40.0), F.least(F.lit(40.0), odds))))
    return voted.withColumn("p_good", F.round(p, 9)).withColumn("kept", ~F.col("base_failed") & (F.col("p_good") >= keep_from))


def quality_rules(docs: DataFrame) -> DataFrame:
    """The whole operator: measures of each document, its votes, posterior and verdict."""
    return score_quality(measures(docs))
