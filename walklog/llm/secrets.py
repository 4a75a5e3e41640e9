"""Secret scans: known shapes by pattern, unknown ones by a battery of randomness tests.

The hypothesis that the battery tests of a token is that it is ordinary text. How random ordinary text looks is measured
on the corpus: the letters of all its texts, cut into stretches as long as the tokens are, go through the same battery. A
token is called random where so few stretches look as random as it does that, at the chosen rate, few of all tokens called so
would be ordinary; this is settled apart for classes of lengths and for tokens with and without digits. Where there is
too little text to compare with, nothing is called random.

Spark's pattern functions give no positions; the gaps left by split and the matches taken by regexp_extract_all, laid
end to end, do. Positions are code points, ends exclusive. Null and empty texts have no spans; matches of one kind do not
overlap, those of different kinds may, and so may random parts of one run that is cut at separators of either sort; none
of these holds another. Texts of any length are one row; repeated rows get a result each; an empty table gives an empty
result. All of it is DataFrame expressions.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from walklog.llm.common import let

#: The patterns of the known kinds, the group whose length counts, and its least length.
_KEYWORDS = "[pP][aA][sS][sS][wW][oO][rR][dD]|[pP][aA][sS][sS][wW][dD]|[sS][eE][cC][rR][eE][tT]|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY]"
ASSIGN = rf"""({_KEYWORDS})["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{12,}"
HEX = r"[0-9a-f]{32,}"
KINDS = {"assign": (ASSIGN, 2, 8), "access": (ACCESS, 0, 16), "hex": (HEX, 0, 32)}
#: A run of encoded characters; the tests below decide whether it looks random.
CANDIDATE = r"(?<![A-Za-z0-9+/_-])[A-Za-z0-9+/_-]{20,}"
_DIGITS, _LOWER, _UPPER = "0123456789", "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
#: Letters of an encoding, and as a character class; what may stand between them. An encoding is one of either.
_LETTERS = {"hex": (_LOWER[:6], "a-f"), "HEX": (_UPPER[:6], "A-F"), "lower": (_LOWER, "a-z"), "upper": (_UPPER, "A-Z"), "mixed": (_UPPER + _LOWER, "A-Za-z")}
_BETWEEN = {"": ("", ""), "-": ("-", "-"), "-_": ("-_", "_-"), "+/": ("+/", "+/"), "+/-_": ("+/-_", "+/_-")}
#: By family (False: tokens without digits): name of the encoding to its alphabet and the pattern of what it can hold.
ALPHABETS: dict[bool, dict[str, tuple[str, str]]] = {
    False: {n + b: (own + sep, f"^[{c}{cs}]+$") for n, (own, c) in _LETTERS.items() if "hex" not in n.lower() for b, (sep, cs) in _BETWEEN.items()},
    True: {n + b: (_DIGITS + own + sep, f"^[0-9{c}{cs}]+$") for n, (own, c) in {"decimal": ("", ""), **_LETTERS}.items() for b, (sep, cs) in _BETWEEN.items()},
}
ALPHABETS[True]["base32"] = (_UPPER + "234567", "^[A-Z2-7]+$")
#: What a candidate run is cut into as well: a prefix or a path must not hide the token that it is joined to.
PARTS = tuple(rf"(?<![A-Za-z0-9{c}])[A-Za-z0-9{c}]{{20,}}" for c in ("", "+/", "_-"))
#: Length classes within which false discoveries are controlled.
STRATA = (20, 28, 40, 64)
#: Lengths of the stretches of ordinary text that the classes are held against.
STRETCHES = (22, 32, 48, 80)
BINS = 20


def _spans(text: Column, kind: Column | str, pattern: str, group: int, least: int) -> Column:
    """Array of start, end, rank, kind and match for the matches whose group is at least so long."""
    empty = F.array().cast("array<struct<start:int,end:int,match:string>>")
    gaps, found = F.split(text, pattern, -1), F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    parts = F.arrays_zip(gaps.alias("gap"), found.alias("match"), F.regexp_extract_all(text, F.lit(pattern), F.lit(group)).alias("part"))
    walk = F.aggregate(
        parts,
        F.struct(F.lit(0).alias("at"), empty.alias("spans")),
        lambda a, p: F.struct(
            (a["at"] + F.coalesce(F.length(p["gap"]), F.lit(0)) + F.coalesce(F.length(p["match"]), F.lit(0))).alias("at"),
            F.when(
                F.coalesce(F.length(p["part"]) >= least, F.lit(False)),
                F.array_append(
                    a["spans"],
                    F.struct(
                        (a["at"] + F.length(p["gap"])).alias("start"),
                        (a["at"] + F.length(p["gap"]) + F.length(p["match"])).alias("end"),
                        p["match"].alias("match"),
                    ),
                ),
            ).otherwise(a["spans"]).alias("spans"),
        ),
    )["spans"]
    return F.when(F.rlike(text, F.lit(pattern)), walk).otherwise(empty)


def _slope(z: Column) -> Column:
    return 1 / (1 + 0.2316419 * F.abs(z))


def _upper_tail(z: Column, slope: Column) -> Column:
    """Chance that a standard normal exceeds z (a published rational approximation, error below 1e-7); slope: _slope(z)."""
    t = slope  # fixed values of the approximation
    series = t * (0.319381530 + t * (-0.356563782 + t * (1.781477937 + t * (-1.821255978 + t * 1.330274429))))
    tail = F.exp(-z * z / 2) * 0.3989422804014327 * series
    return F.when(z >= 0, tail).otherwise(1 - tail)


def infer(token: Column, digits: bool) -> Column:
    """Struct of encoding and alphabet: the smallest of ALPHABETS[digits] that holds the token, by the sorts of its characters."""
    has = lambda chars: F.rlike(token, F.lit(f"[{chars}]"))
    letters = F.when(has("a-z") & has("A-Z"), "mixed")
    if digits:
        letters = letters.when(has("a-z"), F.when(has("g-z"), "lower").otherwise("hex"))
        letters = letters.when(has("A-Z"), F.when(~has("G-Z"), "HEX").when(~has("0189+/_-"), "base32").otherwise("upper")).otherwise("decimal")
    else:
        letters = letters.when(has("A-Z"), "upper").otherwise("lower")
    between = F.when(has("+/"), F.when(has("_-"), "+/-_").otherwise("+/")).when(has("_"), "-_").when(has("-"), "-").otherwise("")
    known = F.rlike(token, F.lit("^[0-9A-Za-z+/_-]+$")) if digits else F.rlike(token, F.lit("^[A-Za-z+/_-]+$"))
    name = F.when(known, F.concat(letters, between))
    table = F.create_map(*(F.lit(x) for n, (chars, _) in ALPHABETS[digits].items() for x in (n, chars)))
    return let(name, lambda n: F.struct(n.alias("encoding"), F.element_at(table, F.coalesce(n, F.lit(""))).alias("alphabet")))


def _total(xs: Column) -> Column:
    return F.aggregate(xs, F.lit(0.0), lambda s, x: s + x)


def _pairs(xs: Column, f) -> Column:
    return F.zip_with(F.slice(xs, 1, F.size(xs) - 1), F.slice(xs, 2, F.size(xs) - 1), f)


_OF_TOKEN = ("n", "k", "squares", "off", "free", "n1", "runs", "sum1", "sum2", "near")


def _deviations(b) -> dict[str, Column]:
    """The greatest deviation, as a standard normal, of the tests with one side and of those with two. b[name], by _OF_TOKEN:
    n, k: lengths of token and alphabet; squares: of the counts of characters; off: chi-squared of the sorts, with `free`
    degrees of freedom; n1, runs: of the upper half of the alphabet; sums of the places, of squares, of neighbours' products."""
    n, k, free = b["n"], b["k"], b["free"]
    z_chi = (k / n * b["squares"] - n - (k - 1)) / F.sqrt(2 * (k - 1) * (1 - 1 / n))
    # cube root of a chi-squared number: about normal even with few degrees of freedom
    z_sorts = (F.cbrt(b["off"] / free) - (1 - 2 / (9 * free))) / F.sqrt(2 / (9 * free))
    mean = 2 * b["n1"] * (n - b["n1"]) / n + 1
    z_runs = (b["runs"] - mean) / F.sqrt(F.greatest((mean - 1) * (mean - 2) / (n - 1), F.lit(1e-9)))
    z_corr = ((n * b["near"] - b["sum1"] * b["sum1"]) / F.greatest(n * b["sum2"] - b["sum1"] * b["sum1"], F.lit(1e-9)) + 1 / (n - 1)) * F.sqrt(n)
    return {"one": F.greatest(z_chi, z_sorts), "two": F.greatest(F.abs(z_runs), F.abs(z_corr))}


def _slopes(d) -> dict[str, Column]:
    return {"one": d["one"], "two": d["two"], "slope1": _slope(d["one"]), "slope2": _slope(d["two"])}


def _four_p(d) -> Column:
    """The least of the four p-values, times four. The tail falls: of tests with as many sides the greatest deviation has it."""
    return F.least(F.lit(1.0), 4 * F.least(_upper_tail(d["one"], d["slope1"]), 2 * _upper_tail(d["two"], d["slope2"])))


def _struct(named: dict[str, Column]) -> Column:
    return F.struct(*(c.alias(n) for n, c in named.items()))


def _least_p(token: Column) -> Column:
    """_four_p of a struct of _OF_TOKEN."""
    return let(let(let(token, lambda b: _struct(_deviations(b))), lambda d: _struct(_slopes(d))), _four_p)


def randomness(token: Column, digits: bool) -> Column:
    """Struct of encoding and p: how well the token agrees with characters drawn evenly from its encoding's alphabet.

    p is the least of four p-values, times four: chi-squared of the counts of characters and of the counts of their
    sorts (digits, small and capital letters, others), runs above and below the middle of the alphabet, correlation of
    neighbours. digits: whether alphabets with digits are considered, or those without; the smallest that holds the
    token is its encoding. Tokens of other characters have neither encoding nor p.
    """
    within = lambda text, c: (F.length(text) - F.length(F.regexp_replace(text, F.lit(c), F.lit("")))).cast("double")

    def coded(b: Column) -> Column:
        chars = F.split(b["token"], "")
        return F.struct(
            b["token"].alias("token"), b["code"]["alphabet"].alias("alphabet"), chars.alias("chars"),
            F.length(b["token"]).cast("double").alias("n"), F.length(b["code"]["alphabet"]).cast("double").alias("k"),
            F.transform(chars, lambda c: (F.position(c, b["code"]["alphabet"]) - 1).cast("double")).alias("at"),
        )

    def counted(b: Column) -> Column:
        n, k, at, chars = b["n"], b["k"], b["at"], b["chars"]
        # characters in order: each run holds all of a kind
        runs = F.regexp_extract_all(F.array_join(F.sort_array(chars), ""), F.lit(r"(.)\1*"), F.lit(0))
        squares = F.aggregate(runs, F.lit(0.0), lambda s, r: s + (F.length(r) * F.length(r)).cast("double"))
        sorts = F.transform(F.array(*map(F.lit, ("[0-9]", "[a-z]", "[A-Z]", "[^0-9A-Za-z]"))), lambda c: F.struct(within(b["token"], c).alias("have"), (n * within(b["alphabet"], c) / k).alias("want")))
        return F.struct(
            n.alias("n"), k.alias("k"), squares.alias("squares"), F.filter(sorts, lambda x: x["want"] > 0).alias("sorts"),
            let(F.transform(at, lambda i: (i * 2 >= k).cast("double")), lambda high: F.struct(_total(high).alias("n1"), (1 + _total(_pairs(high, lambda x, y: F.abs(x - y)))).alias("runs"))).alias("high"),
            _total(at).alias("sum1"), _total(F.transform(at, lambda i: i * i)).alias("sum2"),
            (_total(_pairs(at, lambda x, y: x * y)) + F.element_at(at, 1) * F.element_at(at, -1)).alias("near"),
        )

    def tests(code: Column) -> Column:
        base = F.struct(token.alias("token"), code.alias("code"))
        off = lambda c: F.aggregate(c["sorts"], F.lit(0.0), lambda s, x: s + F.pow(x["have"] - x["want"], 2.0) / x["want"])
        free = lambda c: F.greatest(F.size(c["sorts"]) - 1, F.lit(1)).cast("double")
        own = lambda c: {x: c[x] for x in _OF_TOKEN if x in ("n", "k", "squares", "sum1", "sum2", "near")}
        full = lambda c: _struct(own(c) | {"off": off(c), "free": free(c), "n1": c["high"]["n1"], "runs": c["high"]["runs"]})
        p = _least_p(let(let(let(base, coded), counted), full))
        return F.struct(code["encoding"].alias("encoding"), F.when(code["encoding"].isNotNull(), p).alias("p"))

    return let(infer(token, digits), tests)


#: Of a string of letters, by family and case: digits, small and capital letters of its smallest alphabet, and which of its
#: letters lie in the upper half of that.
_CASES = {
    False: {"mixed": (0, 26, 26, _LOWER), "hex": (0, 26, 0, ""), "lower": (0, 26, 0, _LOWER[13:]), "HEX": (0, 0, 26, ""), "upper": (0, 0, 26, _UPPER[13:])},
    True: {"mixed": (10, 26, 26, _LOWER + _UPPER[21:]), "hex": (10, 6, 0, _LOWER[:6]), "lower": (10, 26, 0, _LOWER[8:]), "HEX": (10, 0, 6, _UPPER[:6]), "upper": (6, 0, 26, _UPPER[16:])},
}


def _halves(t: Column, case: Column) -> Column:
    """t with a character for each letter: 0: in the lower half of both families' alphabets, 1, 2: in the upper one of True or False only, 3: of both."""
    marks = lambda name: "".join("3" if c in _CASES[True][name][3] and c in _CASES[False][name][3] else "2" if c in _CASES[False][name][3] else "1" if c in _CASES[True][name][3] else "0" for c in _LOWER + _UPPER)
    return F.coalesce(*(F.when(case == name, F.translate(t, _LOWER + _UPPER, marks(name))) for name in _CASES[True]))


def letters_counted(token: Column) -> Column:
    """Array of what the battery counts of a string of letters: structs of f (family) and _OF_TOKEN.

    Counts, the sequence and its sums serve both families, whose alphabets only shift the places of letters.
    """

    def cased(t: Column) -> Column:
        return F.struct(t.alias("t"), F.octet_length(t).alias("n"), F.octet_length(F.regexp_replace(t, F.lit("[A-Z]+"), F.lit(""))).alias("small"))

    def sorted_out(b: Column) -> Column:
        t, small = b["t"], b["small"]
        case = F.when((small > 0) & (small < b["n"]), "mixed").when(small > 0, F.when(F.rlike(t, F.lit("[g-z]")), "lower").otherwise("hex"))
        return F.struct(t.alias("t"), b["n"].alias("n"), small.alias("small"), case.otherwise(F.when(F.rlike(t, F.lit("[G-Z]")), "upper").otherwise("HEX")).alias("case"))

    def counted(b: Column) -> Column:
        t, n, small, case = b["t"], b["n"], b["small"], b["case"]
        counts = lambda letters: F.array(*(n - F.octet_length(F.replace(t, F.lit(c), F.lit(""))) for c in letters))
        none, chars = F.array().cast("array<int>"), F.split(t, "")
        of = F.concat(F.when(small > 0, counts(_LOWER)).otherwise(none), F.when(small < n, counts(_UPPER)).otherwise(none))
        # letters of one case are next to each other in every alphabet and may count from anywhere
        mixed = F.transform(chars, lambda c: let(F.ascii(c), lambda x: F.when(x >= 97, x - 71).otherwise(x - 65)).cast("double"))
        at = F.when(case == "mixed", mixed).otherwise(F.transform(chars, lambda c: F.ascii(c).cast("double")))
        return F.struct(
            _halves(t, case).alias("halves"), n.cast("double").alias("n"), small.cast("double").alias("small"), (n - small).cast("double").alias("capital"), case.alias("case"),
            F.aggregate(of, F.lit(0), lambda s, x: s + x * x).cast("double").alias("squares"), at.alias("at"),
        )

    def summed(b: Column) -> Column:
        near = _total(_pairs(b["at"], lambda x, y: x * y)) + F.element_at(b["at"], 1) * F.element_at(b["at"], -1)
        sums = _total(b["at"]).alias("sum1"), F.aggregate(b["at"], F.lit(0.0), lambda s, i: s + i * i).alias("sum2"), near.alias("near")
        return F.struct(*(b[x].alias(x) for x in ("halves", "n", "small", "capital", "case", "squares")), *sums)

    def held(b: Column, family: bool) -> Column:
        def of(digits: int, small: int, capital: int, _: str) -> Column:
            k = digits + small + capital
            wanted = ((b[x], b["n"] * (m / k)) for x, m in (("small", small), ("capital", capital)) if m)
            off = reduce(lambda s, y: s + y, ((have - want) * (have - want) / want for have, want in wanted), b["n"] * (digits / k))
            free = float(max(1, (digits > 0) + (small > 0) + (capital > 0) - 1))
            marks = F.replace(F.replace(b["halves"], F.lit("2" if family else "1"), F.lit("0")), F.lit("1" if family else "2"), F.lit("3"))
            return F.struct(F.lit(float(k)).alias("k"), off.alias("off"), F.lit(free).alias("free"), marks.alias("marks"))

        def runs(x: Column) -> Column:
            w, long = x["marks"], F.octet_length(x["marks"])
            falls = long - F.octet_length(F.replace(w, F.lit("30"), F.lit("3")))
            changes = 2 * falls + F.endswith(w, F.lit("3")).cast("int") - F.startswith(w, F.lit("3")).cast("int")
            own = {"n1": F.octet_length(F.replace(w, F.lit("0"), F.lit(""))).cast("double"), "runs": (1 + changes).cast("double")}
            own |= {i: x[i] for i in ("k", "off", "free")} | {i: b[i] for i in ("n", "squares", "sum1", "sum2", "near")}
            return _struct({"f": F.lit(family)} | {i: own[i] for i in _OF_TOKEN})

        return let(F.coalesce(*(F.when(b["case"] == name, of(*v)) for name, v in _CASES[family].items())), runs)

    return let(let(let(let(let(token, cased), sorted_out), counted), summed), lambda b: F.array(held(b, False), held(b, True)))


def letters_randomness(token: Column) -> Column:
    """What `randomness` finds as p of a string of letters: struct of without (family False) and with (True)."""
    return let(letters_counted(token), lambda x: F.struct(_least_p(F.get(x, F.lit(0))).alias("without"), _least_p(F.get(x, F.lit(1))).alias("with")))


def stretches(text: Column) -> Column:
    """All letters of a text, those in between left out, cut into stretches of the lengths of STRETCHES in turn.

    The last one is shorter; it is left out where it is shorter than any token.
    """
    ends = [sum(STRETCHES[:i]) for i in range(len(STRETCHES))]

    def cut_up(letters: Column) -> Column:
        turns = F.regexp_extract_all(letters, F.lit(f".{{1,{sum(STRETCHES)}}}"), F.lit(0))  # a long text is gone through once
        parts = F.flatten(F.transform(turns, lambda t: F.array(*(F.substr(t, F.lit(at + 1), F.lit(n)) for at, n in zip(ends, STRETCHES, strict=True)))))
        return F.filter(parts, lambda p: F.octet_length(p) >= STRATA[0])

    return let(F.regexp_replace(text, F.lit("[^A-Za-z]+"), F.lit("")), cut_up)


def _candidates(text: Column) -> Column:
    """Array of start, end and match: the candidate runs of a text and, where these hold separators, their parts."""

    def cut_up(s: Column) -> Column:
        parts = F.concat(*(_spans(s["match"], "random", p, 0, STRATA[0]) for p in PARTS))
        parts = F.transform(parts, lambda p: F.struct((p["start"] + s["start"]).alias("start"), (p["end"] + s["start"]).alias("end"), p["match"].alias("match")))
        return F.when(F.rlike(s["match"], F.lit("[+/_-]")), F.array_union(F.array(s), parts)).otherwise(F.array(s))

    return F.flatten(F.transform(_spans(text, "random", CANDIDATE, 0, STRATA[0]), cut_up))


def _outermost(spans: Column) -> Column:
    """Start and end of the spans that lie in no other."""
    ends = F.sort_array(F.transform(spans, lambda s: F.struct(s["start"].alias("start"), (-s["end"]).alias("back"))))
    return F.aggregate(
        ends,
        F.struct(F.lit(-1).alias("to"), F.array().cast("array<struct<start:int,end:int>>").alias("out")),
        lambda a, s: F.struct(
            F.greatest(a["to"], -s["back"]).alias("to"),
            F.when(-s["back"] > a["to"], F.array_append(a["out"], F.struct(s["start"].alias("start"), (-s["back"]).alias("end")))).otherwise(a["out"]).alias("out"),
        ),
    )["out"]


def _stratum(n: Column) -> Column:
    out = F.lit(0)
    for i, least in enumerate(STRATA[1:], 1):
        out = F.when(n >= least, i).otherwise(out)
    return out


def _bin(p: Column) -> Column:
    return F.least(F.lit(20 * BINS), F.floor(-F.log10(F.greatest(p, F.lit(1e-20))) * BINS)).cast("int")


def fdr_bins(counts: list[tuple[bool, int, bool, int, int]], rate: float) -> dict[tuple[bool, int], int]:
    """For each family and length class the greatest bin (of -log10 p) up to which tokens are called random; -1: none.

    counts: (family, length class, whether a stretch of text, bin, how many); 4 * len(STRATA) * (20 * BINS + 1) at most.
    Up to a bin, the tokens called so that are ordinary are at most all tokens times the share of stretches up to it.
    """
    out = {}
    for family in (False, True):
        for s in range(len(STRATA)):
            tokens, text = {}, {}
            for f, x, ordinary, b, n in counts:
                if (f, x) == (family, s):
                    of = text if ordinary else tokens
                    of[b] = of.get(b, 0) + n
            every, stretches = sum(tokens.values()), sum(text.values())
            called, alike, out[family, s] = 0, 0, -1
            for b in range(20 * BINS + 1):
                called += tokens.get(b, 0)
                alike += text.get(b, 0)
                if called and every * (1 + alike) / (1 + stretches) <= rate * called:
                    out[family, s] = b
    return out


def scan_secrets(docs: DataFrame, rate: float = 0.05, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """All columns of docs, and spans (in place of a column of that name): array of start, rank, end, kind, sorted.

    Kinds are those of KINDS and "random": tokens that the battery tells from ordinary text when false discoveries are
    held at this rate. A token is a run or a part of one between separators.
    """
    text = F.coalesce(F.col(text_col), F.lit(""))
    has = lambda t: F.rlike(t, F.lit("[0-9]"))
    test = lambda t: F.when(has(t), randomness(t, True)).otherwise(randomness(t, False))
    tokens = F.transform(_candidates(text), lambda s: F.struct(s["start"], s["end"], has(s["match"]).alias("digits"), test(s["match"]).alias("test")))
    kind = lambda family, n, ordinary, p: (family.alias("f"), _stratum(n).alias("s"), F.lit(ordinary).alias("o"), _bin(p).alias("b"))
    tested = docs.select(F.explode(tokens).alias("t")).select(*kind(F.col("t.digits"), F.col("t.end") - F.col("t.start"), False, F.col("t.test.p")))
    # a row for each stretch and family, so that the arithmetic of the tests is compiled
    rows = docs.select(F.explode(F.flatten(F.transform(stretches(text), letters_counted))).alias("t")).select("t.*")
    for step in (_deviations, _slopes):
        rows = rows.select("f", "n", *(c.alias(n) for n, c in step({c: F.col(c) for c in rows.columns}).items()))
    ordinary = rows.select(*kind(F.col("f"), F.col("n"), True, _four_p({c: F.col(c) for c in rows.columns})))
    counted = tested.unionByName(ordinary).groupBy("f", "s", "o", "b").count()
    bars = fdr_bins([tuple(r) for r in counted.collect()], rate)

    def passes(t: Column) -> Column:
        bar = F.lit(-1)
        for (family, s), b in bars.items():
            bar = F.when((t["digits"] == family) & (_stratum(t["end"] - t["start"]) == s), b).otherwise(bar)
        return _bin(t["test"]["p"]) <= bar

    mark = lambda kind, rank: lambda s: F.struct(s["start"].alias("start"), F.lit(rank).alias("rank"), s["end"].alias("end"), F.lit(kind).alias("kind"))
    every = [F.transform(_spans(text, k, *v), mark(k, i)) for i, (k, v) in enumerate(KINDS.items())]
    every.append(F.transform(_outermost(F.filter(tokens, passes)), mark("random", len(KINDS))))
    return docs.withColumn("spans", F.sort_array(F.concat(*every)))


def redact(scanned: DataFrame, text_col: str = "text", put: str = "[SECRET]") -> DataFrame:
    """scanned, each maximal run of span characters in the text replaced. Null texts stay null."""
    text = F.col(text_col)
    none = F.array().cast("array<string>")
    pieces = F.aggregate(
        F.col("spans"),
        F.struct(F.lit(0).alias("at"), none.alias("out")),
        lambda a, s: F.struct(
            F.greatest(a["at"], s["end"]).alias("at"),
            F.when(
                (s["start"] > a["at"]) | (F.size(a["out"]) == 0),
                F.concat(a["out"], F.array(F.substr(text, a["at"] + 1, s["start"] - a["at"]), F.lit(put))),
            ).otherwise(a["out"]).alias("out"),
        ),
        lambda a: F.array_join(F.concat(a["out"], F.array(F.substr(text, a["at"] + 1))), ""),
    )
    return scanned.withColumn(text_col, F.when(F.size("spans") == 0, text).otherwise(pieces))


def digest(scanned: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """doc_id, counts of the known kinds, base_sha256, spans as one string."""
    said = lambda xs: F.array_join(F.transform(xs, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
    of = lambda kind: F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("long")
    return scanned.select(
        F.col(id_col).alias("doc_id"),
        *(of(k).alias(f"n_{k}") for k in KINDS),
        F.sha2(said(F.filter("spans", lambda s: s["kind"] != "random")), 256).alias("base_sha256"),
        said(F.col("spans")).alias("spans"),
    )
