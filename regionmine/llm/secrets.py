"""Secret scans: fixed patterns, and strings that a battery of randomness tests tells from ordinary
text. DataFrame functions only.

Kinds, in this order: ``assign`` (a name such as password or api_key given a value), ``access``
(access key ids), ``hex`` (long lower-case hexadecimal runs), ``random`` (added by the battery).
Spans count code points, ends exclusive.

Candidates: maximal runs of 20 or more letters of base 64, in either of its alphabets, that have
both a digit and a letter; a run that mixes the alphabets is cut into its runs of one alphabet.
A candidate's encoding is the smallest of hexadecimal, base 32, letters and digits, and base 64
that holds it.

Battery: for uniform noise in the encoding three statistics are near standard normal: chi-squared
uniformity of the letters (cube-root transform), runs above and below the middle of the alphabet,
and lag-one serial correlation. Three times the smallest of their two-sided tails, at most 1, is
the score: noise scores anywhere between 0 and 1, ordinary text next to 0.

False discovery control: the hypothesis to reject is that a candidate is no secret. How ordinary
strings of its length class and encoding score is taken from the table itself: each document gives
one piece of its running text (long runs taken out); its length class, encoding and place follow
from a hash of the text. Some reference strings of common words stand beside
them, so that a small table has a scale too. A candidate's p-value is the share of ordinary
strings that score as high. Per length class, because short strings give the tests little power,
the step-up rule then picks the largest p-value at which the expected share of ordinary strings
among those reported stays below the rate. Candidates that overlap a base span are not tested.
Only histograms of scores, a fixed number of counts, reach the driver.
"""

from __future__ import annotations

import math
from collections import Counter
from functools import cache

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common

#: The three base patterns, least lengths, and kinds in their order.
ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"[0-9a-f]{24,}"
ASSIGN_LEAST, ACCESS_LEAST = 6, 20
KINDS = ("assign", "access", "hex", "random")

RUN, PARTS = r"[A-Za-z0-9+/_-]{20,}", (r"[A-Za-z0-9_-]{20,}", r"[A-Za-z0-9+/]{20,}")
#: Encodings by name, the letters in order.
ENCODINGS = (
    ("hex", "0123456789abcdef"),
    ("HEX", "0123456789ABCDEF"),
    ("base32", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"),
    ("alnum", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"),
    ("base64", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"),
    ("base64url", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789-_"),
)
#: Least length of each class.
CLASSES = (20, 28, 40, 64, 128)
#: Scales of ordinary strings: the encoding whose letters they are cut to, and what parts words.
SCALES = ((0, ""), (2, ""), (3, ""), (4, "/"))
SCALE_OF = (0, 0, 1, 2, 3, 3)
#: Common words of the reference strings, and how many of these there are for each
#: class and encoding.
COMMON = (
    "the of and to in is that for it as was with be by on not he his but at are this have from or had an they which one you were all her she there would their "
    "we him been has when who will no more if out so said what up its about than into them can only other new some could time these two may then do first any my "
    "now such like our over man me even most made after also did many before must through back years where much your way well down should because each just state"
).split()
REFERENCES = 4999
RATE = 0.05
BINS = 200

SPANS = "array<struct<start:int,kind:int,end:int>>"
FOUND = "array<struct<start:int,end:int,token:string>>"
#: Matches whose places are summed up by themselves.
STRETCH = 256


def _matches(text: Column, pattern: str, group: int = 0) -> Column:
    """start, end, token (the group's text) of all matches, leftmost first. The gaps between
    matches give the places that extracting alone does not; they are summed up stretch by stretch,
    so that many matches in a long text cost no square."""
    whole, part = (F.regexp_extract_all(text, F.lit(pattern), F.lit(g)) for g in (0, group))
    gaps = F.transform(F.split(text, pattern, -1), F.length)
    steps = F.zip_with(F.arrays_zip(whole.alias("m"), part.alias("g")), gaps, lambda m, gap: F.struct(gap.alias("gap"), F.length(m["m"]).alias("n"), m["g"].alias("token")))

    def located(steps: Column) -> Column:
        last = F.greatest(F.floor((F.size(steps) - 1) / STRETCH).cast("int"), F.lit(0))
        return common.bound(F.transform(F.sequence(F.lit(0), last), lambda c: F.slice(steps, c * STRETCH + 1, STRETCH)), placed)

    def placed(stretches: Column) -> Column:
        length = lambda x: x["gap"] + F.coalesce(x["n"], F.lit(0))
        totals = F.transform(stretches, lambda s: F.aggregate(s, F.lit(0), lambda acc, x: acc + length(x)))
        bases = F.aggregate(totals, F.array(F.lit(0)), lambda acc, t: F.concat(acc, F.array(F.element_at(acc, -1) + t)))

        def step(acc: Column, x: Column) -> Column:
            end = acc["at"] + length(x)
            one = F.struct((acc["at"] + x["gap"]).alias("start"), end.alias("end"), x["token"].alias("token"))
            return F.struct(end.alias("at"), F.concat(acc["found"], F.array(one)).alias("found"))

        def of(stretch: Column, base: Column) -> Column:
            return F.aggregate(stretch, F.struct(base.alias("at"), F.array().cast(FOUND).alias("found")), step)["found"]

        return F.flatten(F.filter(F.zip_with(stretches, bases, of), lambda x: x.isNotNull()))

    found = F.filter(common.bound(steps, located), lambda x: x["token"].isNotNull())
    return F.when(text.rlike(pattern), found).otherwise(F.array().cast(FOUND))


def _located(text: Column, pattern: str, kind: int, least: int = 0, group: int = 0) -> Column:
    """Spans of the matches whose group has at least so many characters."""
    long_enough = F.filter(_matches(text, pattern, group), lambda x: F.length(x["token"]) >= least)
    return F.transform(long_enough, lambda x: F.struct(x["start"].alias("start"), F.lit(kind).alias("kind"), x["end"].alias("end"))).cast(SPANS)


def base_spans(text: Column) -> Column:
    """The spans of the base patterns, by start, then kind."""
    return F.array_sort(F.concat(_located(text, ASSIGN, 0, ASSIGN_LEAST, 2), _located(text, ACCESS, 1, ACCESS_LEAST), _located(text, HEX, 2)))


def _encoding(token: Column) -> Column:
    """Place in ENCODINGS of the smallest one that holds the string; null if none does."""
    out = F.lit(None).cast("int")
    for k, (_, letters) in reversed(list(enumerate(ENCODINGS))):
        quoted = "".join("\\" + c if c in "+/-" else c for c in letters)
        out = F.when(token.rlike(f"^[{quoted}]+$"), F.lit(k)).otherwise(out)
    return out


def score(token: Column, encoding: Column) -> Column:
    """The battery's score of a string of letters of the encoding (a place in ENCODINGS)."""
    alphabet = F.element_at(F.array(*[F.lit(letters) for _, letters in ENCODINGS]), encoding + 1)

    def judged(places: Column, k: Column) -> Column:
        n = F.size(places).cast("double")
        square = F.aggregate(F.array_distinct(places), F.lit(0.0), lambda a, x: a + F.pow(F.size(F.filter(places, lambda y: y == x)).cast("double"), F.lit(2.0)))
        free = k - 1
        chi = F.greatest(k / n * square - n, F.lit(0.0))
        # cube root of the mean-matched statistic; its variance is below that of the limit law by 1 - 1/n
        spread = 2.0 / (9.0 * free) * (1 - 1 / n)
        z_chi = (F.pow(chi / free, F.lit(1.0 / 3)) - (1 - 2.0 / (9.0 * free))) / F.sqrt(spread)
        up = F.aggregate(places, F.lit(0), lambda a, x: a + (x * 2 >= k).cast("int")).cast("double")
        # of neighbours: changes of side, and products about the middle
        middle = (k - 1) / 2.0
        start = F.struct(F.lit(None).cast("int").alias("x"), F.lit(1).alias("runs"), F.lit(0.0).alias("product"))

        def step(acc: Column, y: Column) -> Column:
            x = acc["x"]
            turn = F.when(x.isNull() | ((x * 2 >= k) == (y * 2 >= k)), 0).otherwise(1)
            return F.struct(y.alias("x"), (acc["runs"] + turn).alias("runs"), (acc["product"] + F.when(x.isNull(), 0.0).otherwise((x - middle) * (y - middle))).alias("product"))

        def combined(ends: Column) -> Column:
            mean_runs = 1 + 2 * up * (n - up) / n
            var_runs = F.greatest((mean_runs - 1) * (mean_runs - 2) / (n - 1), F.lit(1e-9))
            z_runs = (ends["runs"] - mean_runs) / F.sqrt(var_runs)
            z_serial = ends["product"] / ((k * k - 1) / 12.0) / F.sqrt(n - 1)
            return F.least(3 * F.least(*[_two_sided(z) for z in (z_chi, z_runs, z_serial)]), F.lit(1.0))

        return common.bound(F.aggregate(places, start, step), combined)

    letters = F.struct(F.transform(F.split(token, ""), lambda c: F.call_function("instr", alphabet, c) - 1).alias("places"), F.length(alphabet).cast("double").alias("k"))
    return common.bound(letters, lambda s: judged(s["places"], s["k"]))


def _two_sided(z: Column) -> Column:
    """Two-sided tail of the standard normal law, by a rational approximation good to 1e-7."""
    x = F.abs(z) / F.lit(2.0**0.5)
    t = 1 / (1 + 0.3275911 * x)
    poly = t * (0.254829592 + t * (-0.284496736 + t * (1.421413741 + t * (-1.453152027 + t * 1.061405429))))
    return poly * F.exp(-x * x)


def _class(length: Column) -> Column:
    out = F.lit(0)
    for i, least in enumerate(CLASSES):
        out = F.when(length >= least, F.lit(i)).otherwise(out)
    return out


def _bin(score: Column) -> Column:
    return F.least(F.floor(score * BINS), F.lit(BINS - 1)).cast("int")


def candidates(text: Column) -> Column:
    """start, end, slot (of length class and scale) and bin (of the score) of every candidate."""
    runs = F.transform(_matches(text, RUN), lambda r: F.struct(r["start"].alias("start"), r["end"].alias("end"), r["token"].alias("token"), _encoding(r["token"]).alias("e")))

    def cut(r: Column) -> Column:
        pieces = F.array_distinct(F.concat(*[_matches(r["token"], p) for p in PARTS]))
        return F.transform(pieces, lambda x: F.struct((r["start"] + x["start"]).alias("start"), (r["start"] + x["end"]).alias("end"), x["token"].alias("token"), _encoding(x["token"]).alias("e")))

    each = F.flatten(F.transform(runs, lambda r: F.when(r["e"].isNotNull(), F.array(r)).otherwise(cut(r))))
    both = F.filter(each, lambda x: x["token"].rlike("[0-9]") & x["token"].rlike("[A-Za-z]"))
    scale = F.array(*map(F.lit, SCALE_OF))
    slot = lambda x: _class(x["end"] - x["start"]) * len(SCALES) + F.element_at(scale, x["e"] + 1)
    return F.transform(both, lambda x: F.struct(x["start"].alias("start"), x["end"].alias("end"), slot(x).alias("slot"), _bin(score(x["token"], x["e"])).alias("bin")))


def ordinary(text: Column) -> Column:
    """slot and bin of one piece of the running text: at most one a document, none if it is short."""
    of_hash = lambda salt, n: F.pmod(F.xxhash64(F.lit(salt), text), n).cast("int")
    size = F.element_at(F.array(*map(F.lit, CLASSES)), of_hash(1, F.lit(len(CLASSES))) + 1)
    out = F.lit(None).cast("array<struct<slot:int,bin:int>>")
    for k, (e, between) in enumerate(SCALES):
        letters = ENCODINGS[e][1]
        plain = F.regexp_replace(text, RUN, " ")
        cased = F.lower(plain) if letters == letters.lower() else F.upper(plain) if letters == letters.upper() else plain
        quoted = "".join("\\" + c if c in "+/-" else c for c in letters)

        def piece(s: Column) -> Column:
            at = of_hash(2, F.greatest(F.length(s) - size + 1, F.lit(1))) + 1
            one = F.struct((_class(size) * len(SCALES) + k).alias("slot"), _bin(score(F.substring(s, at, size), F.lit(e))).alias("bin"))
            return F.when(F.length(s) >= size, F.array(one))

        out = F.when(of_hash(3, F.lit(len(SCALES))) == k, common.bound(F.regexp_replace(cased, f"[^{quoted}]+", between), piece)).otherwise(out)
    return F.coalesce(out, F.array().cast("array<struct<slot:int,bin:int>>"))


@cache
def reference_scores() -> dict[tuple[int, int], int]:
    """(slot, bin) counts of the reference strings, by the battery over whole arrays of them."""
    rng, out = np.random.default_rng(11), Counter()
    tails = np.vectorize(lambda z: math.erfc(abs(z) / math.sqrt(2)))
    for k, (e, between) in enumerate(SCALES):
        letters = ENCODINGS[e][1]
        fold = str.lower if letters == letters.lower() else str.upper if letters == letters.upper() else str
        words = ["".join(x for x in fold(w) if x in letters) + between for w in COMMON]
        text = "".join(words[i] for i in rng.integers(0, len(words), 100_000))
        line, q = np.array([letters.index(x) for x in text]), len(letters)
        for c, size in enumerate(CLASSES):
            at = rng.integers(0, len(line) - size, REFERENCES)
            x = line[at[:, None] + np.arange(size)]
            square = sum((x == v).sum(axis=1) ** 2 for v in range(q))
            chi = np.maximum(q / size * square - size, 0.0)
            z_chi = ((chi / (q - 1)) ** (1 / 3) - (1 - 2 / (9 * (q - 1)))) / math.sqrt(2 / (9 * (q - 1)) * (1 - 1 / size))
            high = 2 * x >= q
            up = high.sum(axis=1)
            mean = 1 + 2 * up * (size - up) / size
            z_runs = (1 + (high[:, 1:] != high[:, :-1]).sum(axis=1) - mean) / np.sqrt(np.maximum((mean - 1) * (mean - 2) / (size - 1), 1e-9))
            y = x - (q - 1) / 2
            z_serial = (y[:, 1:] * y[:, :-1]).sum(axis=1) / ((q * q - 1) / 12) / math.sqrt(size - 1)
            scores = np.minimum(1.0, 3 * np.min([tails(z) for z in (z_chi, z_runs, z_serial)], axis=0))
            for b, n in Counter(np.minimum((BINS * scores).astype(int), BINS - 1).tolist()).items():
                out[c * len(SCALES) + k, b] += n
    return dict(out)


def thresholds(found: DataFrame, rate: float = RATE) -> list[int]:
    """For each slot the least bin that is reported (BINS: none). ``found`` has the columns
    ``tested`` and ``drawn``, arrays with slot and bin."""
    each = lambda c, kind: found.select(F.explode(c).alias("x")).select(F.lit(kind).alias("kind"), "x.slot", "x.bin")
    counts = each("tested", 0).unionByName(each("drawn", 1)).groupBy("kind", "slot", "bin").count().collect()  # at most 2 x slots x BINS rows
    slots = len(CLASSES) * len(SCALES)
    tested, drawn = ([[0] * BINS for _ in range(slots)] for _ in range(2))
    for kind, slot, b, n in counts:
        (drawn if kind else tested)[slot][b] += n
    for (slot, b), n in reference_scores().items():
        drawn[slot][b] += n
    out = [BINS] * slots
    for c in range(len(CLASSES)):
        own = range(c * len(SCALES), (c + 1) * len(SCALES))
        steps = []  # (p-value, candidates, slot, bin)
        for slot in own:
            above, total = 0, sum(drawn[slot])
            for b in reversed(range(BINS)):
                above += drawn[slot][b]
                if tested[slot][b]:
                    steps.append(((1 + above) / (1 + total), tested[slot][b], slot, b))
        all_of_class, ranked, good = sum(n for _, n, _, _ in steps), 0, 0.0
        for p, n, _, _ in sorted(steps):
            ranked += n
            if p <= rate * ranked / all_of_class:
                good = p
        for p, _, slot, b in steps:
            if p <= good:
                out[slot] = min(out[slot], b)
    return out


def _apart(found: Column, base: Column) -> Column:
    """Candidates that overlap no base span."""
    return F.filter(found, lambda c: ~F.exists(base, lambda b: (b["start"] < c["end"]) & (c["start"] < b["end"])))


def added_spans(tested: Column, cuts: list[int]) -> Column:
    """The reported ones of the tested candidates, as spans."""
    limits = F.array(*map(F.lit, cuts))
    good = F.filter(tested, lambda c: c["bin"] >= F.element_at(limits, c["slot"] + 1))
    return F.transform(good, lambda c: F.struct(c["start"].alias("start"), F.lit(3).alias("kind"), c["end"].alias("end")))


def spans_text(spans: Column) -> Column:
    names = F.array(*map(F.lit, KINDS))
    return F.array_join(F.transform(spans, lambda s: F.concat(F.element_at(names, s["kind"] + 1), F.lit(":"), s["start"].cast("string"), F.lit(":"), s["end"].cast("string"))), ",")


def scan(docs: DataFrame, rate: float = RATE) -> DataFrame:
    """doc_id, base, spans (arrays of start, kind, end; ``spans`` has all, by start, then kind).
    Null text is empty and has none; repeated rows are scanned each; an empty table gives an empty
    result. What is found is written, without texts, before thresholds are set."""
    rows = common.text_of(docs).select("doc_id", "text", base_spans(F.col("text")).alias("base"))
    found = rows.select("doc_id", "base", _apart(candidates(F.col("text")), F.col("base")).alias("tested"), ordinary(F.col("text")).alias("drawn"))
    found = common.written(found, "secret-spans")
    cuts = thresholds(found, rate)
    return found.select("doc_id", "base", F.array_sort(F.concat("base", added_spans(F.col("tested"), cuts))).alias("spans"))


def redact(docs: DataFrame, mark: str = "[SECRET]", rate: float = RATE) -> DataFrame:
    """The documents with every span replaced by ``mark``; overlapping spans by one. Other columns,
    whatever their names, and null texts stay as they are. The documents are written with what is
    found in them, so that no text is tested twice."""
    base, tested, drawn = (common.unused(docs, c) for c in ("_base", "_tested", "_drawn"))
    text = F.coalesce(F.col("text"), F.lit(""))
    wide = docs.withColumn(base, base_spans(text))
    wide = common.written(wide.select("*", _apart(candidates(text), F.col(base)).alias(tested), ordinary(text).alias(drawn)), "scanned")
    cuts = thresholds(wide.select(F.col(tested).alias("tested"), F.col(drawn).alias("drawn")), rate)
    spans = F.array_sort(F.concat(F.col(base), added_spans(F.col(tested), cuts)))
    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("out"))

    def cut(spans: Column) -> Column:
        def step(acc: Column, s: Column) -> Column:
            piece = F.concat(acc["out"], F.array(F.substring(text, acc["at"] + 1, s["start"] - acc["at"]), F.lit(mark)))
            return F.struct(F.greatest(acc["at"], s["end"]).alias("at"), F.when(s["start"] >= acc["at"], piece).otherwise(acc["out"]).alias("out"))

        def finished(acc: Column) -> Column:
            return F.concat(F.array_join(acc["out"], ""), F.substring(text, acc["at"] + 1, F.length(text)))

        return F.when(F.size(spans) > 0, F.aggregate(spans, start, step, finished)).otherwise(F.col("text"))

    return wide.withColumn("text", common.bound(spans, cut)).select(*[F.col(f"`{c}`") for c in docs.columns])
