"""Secret scans by patterns and by a battery of randomness tests. DataFrame functions only.

Candidates are runs of 16 or more key characters with a letter and a digit, and runs of 24 or more with letters only; shorter ones tell too little. A
leading name such as ``sk_live_`` is set aside, and separators between characters of a plain alphabet go. The encoding is then inferred from the
characters, and three tests ask whether they are uniform over that alphabet: chi-squared over symbols, runs of its upper and lower
half, correlation of neighbours. Fisher's rule makes them one p, uniform for random keys and near 0 for words and counters.
False discoveries are held down apart for each encoding and class of lengths, as short runs tell less: of the runs with
p above a cut, twice as many as lie above one half, times the share above the cut, are taken to be random; the cut is the
lowest for which at most ``RATE`` of what it lets through isn't, give or take a standard error. That needs counts of different runs over the whole corpus: a histogram of bounded size.
Whoever is in a class with too few random runs among many words isn't found: there the rate can't be kept.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import let, starts

#: Kinds by name, in order, with pattern, the group whose length counts, and that length. Fixed values.
BASE = (
    ("assign", r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6),
    ("access", r"AKIA[A-Z0-9]+", 0, 20),
    ("hex", r"[0-9a-f]{24,}+", 0, 24),
)
#: Kind of the spans that the battery adds.
ADDED = "random"
CANDIDATE = (
    r"(?<![A-Za-z0-9+/_-])(?=[A-Za-z0-9+/_-]{16})(?:(?=[A-Za-z+/_-]*+[0-9])(?=[0-9+/_-]*+[A-Za-z])[A-Za-z0-9+/_-]++|[+/_-]*+[A-Za-z][A-Za-z+/_-]{23,}+(?![0-9]))={0,2}"
)
#: A name before a key, which is left out of the tests if a key's length remains.
NAMED = r"^(?:[A-Za-z][A-Za-z0-9]{0,7}[_-]){1,3}(?=[A-Za-z0-9+/_-]{16})"
_DIGITS, _LOWER = "0123456789", "abcdefghijklmnopqrstuvwxyz"
#: Encodings with the pattern of the whole run, padding and (but for the last) separators gone, and the alphabet; the first that fits counts.
ENCODINGS = (
    ("hex", r"^([0-9a-f]+|[0-9A-F]+)$", _DIGITS + "abcdef"),
    ("base26", r"^([a-z]+|[A-Z]+)$", _LOWER),
    ("base32", r"^[A-Z2-7]+$", _LOWER + "234567"),
    ("base36", r"^([0-9a-z]+|[0-9A-Z]+)$", _DIGITS + _LOWER),
    ("base52", r"^[A-Za-z]+$", _LOWER.upper() + _LOWER),
    ("base62", r"^[A-Za-z0-9]+$", _LOWER.upper() + _LOWER + _DIGITS),
    ("base64", r"^(?=.*[A-Z])(?=.*[a-z]).+$", _LOWER.upper() + _LOWER + _DIGITS + "+/"),
)
#: Lengths at which a class of lengths begins.
CLASSES = (16, 20, 28, 40, 64, 128)
RATE = 0.1
BINS = 20


def _tail(z: Column) -> Column:
    """P(|N| > |z|) of a standard normal N; error under 2e-7 (Abramowitz and Stegun, 7.1.26)."""
    sums = (1.061405429, -1.453152027, 1.421413741, -0.284496736, 0.254829592)

    def at(x: Column) -> Column:
        return let(1 / (1 + 0.3275911 * x), lambda t: F.least(F.lit(1.0), reduce(lambda a, c: (a + c) * t, sums, F.lit(0.0)) * F.exp(-x * x)))

    return let(F.abs(z) / 2**0.5, at)


def spans(text: Column, kind: str, pattern: str, group: int = 0, least: int = 1) -> Column:
    """Array of (start, order, kind, end, match): code points, end exclusive; matches whose group is shorter than ``least`` go."""
    order = F.lit([k for k, *_ in BASE].index(kind) if kind != ADDED else len(BASE))
    whole, part = F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), F.regexp_extract_all(text, F.lit(pattern), F.lit(group))
    none = F.lit([]).cast("array<struct<start:int,order:int,kind:string,end:int,match:string>>")

    def located(rows: Column) -> Column:
        steps = F.transform(rows, lambda x: F.length(x["between"]) + F.length(x["whole"]))

        def one(x: Column, before: Column) -> Column:
            start = before + F.length(x["between"])
            return F.struct(start.alias("start"), order.alias("order"), F.lit(kind).alias("kind"), (start + F.length(x["whole"])).alias("end"), x["whole"].alias("match"), (F.length(x["part"]) >= least).alias("long"))

        return F.transform(F.filter(F.zip_with(rows, starts(steps), one), lambda x: x["long"]), lambda x: x.dropFields("long"))

    zipped = F.arrays_zip(F.split(text, pattern, -1).alias("between"), whole.alias("whole"), part.alias("part"))
    found = let(zipped, lambda x: let(F.slice(x, F.lit(1), F.size(x) - 1), located))
    return F.when(F.rlike(text, F.lit(pattern)), found).otherwise(none)


def battery(run: Column, alphabet: str) -> Column:
    """Fisher's p of the three tests on a run of characters of the alphabet, in either case where the alphabet has one."""
    k = len(alphabet)
    plain = F.rtrim(run, F.lit("="))
    shaped = F.translate(plain, "-_", "+/") if k > 36 else F.lower(plain)
    codes = F.transform(F.split(shaped, ""), lambda c: (F.position(c, F.lit(alphabet)) - 1).cast("double"))
    return let(codes, lambda x: _fisher(x, k))


def _total(a: Column) -> Column:
    return F.aggregate(a, F.lit(0.0), lambda s, v: s + v)


def _ahead(a: Column) -> Column:
    return F.slice(a, F.lit(2), F.size(a))


def _paired(a: Column, f: Callable[[Column, Column], Column]) -> Column:
    """The sum of f over neighbours."""
    return _total(F.zip_with(F.slice(a, F.lit(1), F.size(a) - 1), _ahead(a), f))


def _uniform(x: Column, n: Column, k: int) -> Column:
    squares = _total(F.transform(F.sequence(F.lit(0), F.lit(k - 1)), lambda i: F.pow(F.size(F.filter(x, lambda v: v == i)), F.lit(2.0))))
    z = (squares * k / n - n - (k - 1)) / F.sqrt(2.0 * (k - 1) * (1 - 1 / n))
    return let(z, lambda z: F.when(z > 0, _tail(z) / 2).otherwise(1 - _tail(z) / 2))


def _runs(x: Column, n: Column, k: int) -> Column:
    def of(ones: Column, changes: Column) -> Column:
        return let(2 * ones * (n - ones) / n + 1, lambda mean: let((mean - 1) * (mean - 2) / (n - 1), lambda spread: F.when(spread > 0, _tail((changes + 1 - mean) / F.sqrt(spread))).otherwise(0.0)))

    high = F.transform(x, lambda v: F.when(v >= k / 2, 1.0).otherwise(0.0))
    return let(high, lambda h: let(_total(h), lambda ones: let(_paired(h, lambda a, b: F.abs(a - b)), lambda changes: of(ones, changes))))


def _serial(x: Column, n: Column) -> Column:
    def of(centre: Column) -> Column:
        power = _total(F.transform(x, lambda v: (v - centre) * (v - centre)))
        shared = _paired(x, lambda a, b: (a - centre) * (b - centre))
        return let(F.try_divide(shared, power), lambda r: F.when(r.isNotNull(), _tail((r + 1 / n) * F.sqrt(n))).otherwise(0.0))

    return let(_total(x) / n, of)


def _fisher(x: Column, k: int) -> Column:
    def of(n: Column) -> Column:
        logs = [F.ln(F.greatest(p, F.lit(1e-12))) for p in (_uniform(x, n, k), _runs(x, n, k), _serial(x, n))]
        return let(-reduce(Column.__add__, logs), lambda half: F.exp(-half) * (1 + half + half * half / 2))

    return let(F.size(x).cast("double"), of)


def candidates(text: Column) -> Column:
    """Array of spans, each with its encoding (null: none fits), class of lengths and p."""

    def measure(s: Column) -> Column:
        return let(F.regexp_replace(F.rtrim(s["match"], F.lit("=")), NAMED, ""), lambda run: let(F.translate(run, "-_", ""), lambda core: of(s, run, core)))

    def of(s: Column, run: Column, core: Column) -> Column:
        encoding, p = F.lit(None).cast("string"), F.lit(0.0)
        for name, pattern, alphabet in reversed(ENCODINGS):
            tested = run if name == "base64" else core
            # separators between words of both cases may as well be symbols of the URL-safe alphabet
            fits = F.rlike(tested, F.lit(pattern)) & ((F.lit(True) if name not in ("base52", "base62") else core == run))
            encoding, p = F.when(fits, name).otherwise(encoding), F.when(fits, battery(tested, alphabet)).otherwise(p)
        n = F.length(core)
        size = reduce(Column.__add__, [(n >= c).cast("int") for c in CLASSES])
        return s.withField("encoding", encoding).withField("size", size).withField("p", p)

    return F.transform(spans(text, ADDED, CANDIDATE), measure)


def cuts(documents: DataFrame, rate: float = RATE) -> dict[str, float]:
    """The p from which runs count as keys, by ``encoding:class``. Counts every different run of all texts, however often it is repeated; a row for each class and bin reaches the driver."""
    runs = documents.select(F.explode(candidates(F.coalesce("text", F.lit("")))).alias("c")).where(F.col("c.encoding").isNotNull())
    bin_ = F.least(F.floor(F.col("c.p") * BINS), F.lit(BINS - 1)).cast("int")
    different = runs.select(F.concat_ws(":", "c.encoding", "c.size").alias("k"), bin_.alias("b"), F.sha2("c.match", 256).alias("run")).distinct()
    bins = different.groupBy("k", "b").count()
    seen: dict[str, list[int]] = {}
    for row in bins.collect():
        seen.setdefault(row["k"], [0] * BINS)[row["b"]] = row["count"]
    found = {}
    for k, n in seen.items():
        upper = 2 * sum(n[BINS // 2 :])
        for b in range(1, BINS):
            through = sum(n[b:])
            # the share is known to a standard error of 1 / sqrt(through) at best
            if through and 1 - min(1.0, upper * (1 - b / BINS) / through) <= rate + through**-0.5:
                found[k] = b / BINS
                break
    return found


def measured(documents: DataFrame) -> DataFrame:
    """The same rows with _base, spans of the patterns in order of start, then kind, and _runs, the battery's candidates.

    Both come out of a generator of one row, so that no later expression makes Spark work them out again.
    """
    text = F.coalesce("text", F.lit(""))
    base = F.transform(F.array_sort(F.concat(*(spans(text, *k) for k in BASE))), lambda s: s.dropFields("match"))
    return documents.select("*", F.inline(F.array(F.struct(base.alias("_base"), candidates(text).alias("_runs")))))


def with_added(base: Column, runs: Column, levels: dict[str, float]) -> Column:
    """All spans in order of start, then kind. A run that overlaps a base span isn't added again."""
    if not levels:
        return base
    level = F.create_map(*(F.lit(x) for kv in levels.items() for x in kv))
    flagged = lambda c: F.coalesce(c["p"] >= F.element_at(level, F.concat_ws(":", c["encoding"], c["size"].cast("string"))), F.lit(False))
    apart = lambda c: ~F.exists(base, lambda b: (b["start"] < c["end"]) & (c["start"] < b["end"]))
    more = F.transform(F.filter(runs, lambda c: flagged(c) & apart(c)), lambda c: c.dropFields("match", "encoding", "size", "p"))
    return F.array_sort(F.concat(base, more))


def listed(found: Column) -> Column:
    return F.array_join(F.transform(found, lambda s: F.concat_ws(":", s["kind"], s["start"], s["end"])), ",")


def scan(documents: DataFrame, levels: dict[str, float] | None = None) -> DataFrame:
    """(doc_id, base, found) for every row: arrays of (start, order, kind, end). Null texts count as empty; other columns are ignored."""
    levels = cuts(documents) if levels is None else levels
    return measured(documents.select("doc_id", "text")).select("doc_id", F.col("_base").alias("base"), with_added(F.col("_base"), F.col("_runs"), levels).alias("found"))


def redact(documents: DataFrame, mask: str = "[SECRET]", levels: dict[str, float] | None = None) -> DataFrame:
    """The same rows and columns, whatever the columns are called, with every span of the text replaced; overlapping spans become one mask. Null texts stay null."""
    levels = cuts(documents) if levels is None else levels
    columns = documents.columns
    numbered = documents.toDF(*(f"c{i}" for i in range(len(columns))))  # no column's own name can clash from here on
    place = f"c{columns.index('text')}"
    text, spans = F.col(place), F.col("spans")
    rows = measured(numbered.withColumn("text", text))
    marked = rows.select(*numbered.columns, F.inline(F.array(F.struct(with_added(F.col("_base"), F.col("_runs"), levels).alias("spans")))))

    def add(acc: Column, s: Column) -> Column:
        fresh = s["start"] >= acc["at"]
        out = F.when(fresh, F.concat(acc["out"], F.substring(text, acc["at"] + 1, s["start"] - acc["at"]), F.lit(mask))).otherwise(acc["out"])
        return F.struct(F.greatest(acc["at"], s["end"]).alias("at"), out.alias("out"))

    clean = F.aggregate(spans, F.struct(F.lit(0).alias("at"), F.lit("").alias("out")), add, lambda a: F.concat(a["out"], F.substring(text, a["at"] + 1, F.length(text))))
    masked = F.when(F.size(spans) > 0, clean).otherwise(text)
    return marked.select(*((masked if c == place else F.col(c)).alias(name) for c, name in zip(numbered.columns, columns, strict=True)))
