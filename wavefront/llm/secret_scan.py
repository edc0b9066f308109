"""Secret scans with DataFrame functions only: fixed patterns plus a randomness battery.

Patterns give the base spans.  Positions come from ``split`` and ``regexp_extract_all``
together: the pieces between matches and the matches alternate, so running sums of their
lengths are the spans, in code points.

The battery judges every maximal run of 20 or more token characters.  Its encoding is
inferred (hex, base32, 36, 62, 64, url-safe 64, letters only); over that alphabet come

* chi-squared uniformity, against two alternatives: it must fit the uniform law, and its
  p-value under *ordinary text* (a non-central chi-squared whose offset grows with the
  length) is the token's evidence of being a secret, so short tokens weigh little;
* the runs test of symbols above and below the middle of the alphabet;
* the lag-1 serial correlation.

A token that fails fit, runs or correlation has p = 1.  Evidence then passes a
Benjamini-Hochberg step within its document, with weights in proportion to token length
(length-aware false-discovery control); survivors become spans of kind ``random``.

One narrow stage: no shuffle, no Python, memory bounded by one row.  Running sums go in chunks, every
array is bound once and texts are cut in chunks before spans are taken out, so the work grows in
proportion to a text's length and matches.

Defined cases: null text is empty (no spans; the digest of the empty string); texts of any
length are scanned whole; repeated rows and null ids pass through; an empty table gives no
rows; the caller's columns travel in one struct, so none can clash; ``redact`` gives them back.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import shared

#: The base kinds in order.
ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{16,}"
HEX = r"[0-9a-f]{24,}"
CANDIDATE = r"(?<![A-Za-z0-9+/_-])[A-Za-z0-9+/_-]{20,}+={0,2}"
KINDS = ("assign", "access", "hex", "random")
SHORTEST_VALUE = 6

DIGITS, LOWER, UPPER = "0123456789", "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
#: name, what the token must match, alphabet, collision probability of ordinary text in it.
ENCODINGS = (
    ("hex", r"^(?=.*[0-9])(?=.*[a-f])[0-9a-f]+$", DIGITS + "abcdef", 0.12),
    ("HEX", r"^(?=.*[0-9])(?=.*[A-F])[0-9A-F]+$", DIGITS + "ABCDEF", 0.12),
    ("base32", r"^(?=.*[2-7])[A-Z2-7]+=*$", UPPER + "234567", 0.065),
    ("base36", r"^(?=.*[0-9])[a-z0-9]+$", DIGITS + LOWER, 0.065),
    ("BASE36", r"^(?=.*[0-9])[A-Z0-9]+$", DIGITS + UPPER, 0.065),
    ("base62", r"^(?=.*[0-9])[A-Za-z0-9]+=*$", DIGITS + UPPER + LOWER, 0.065),
    ("base64", r"^(?=.*[0-9])[A-Za-z0-9+/]+=*$", UPPER + LOWER + DIGITS + "+/", 0.065),
    ("url64", r"^(?=.*[0-9])[A-Za-z0-9_-]+=*$", UPPER + LOWER + DIGITS + "-_", 0.065),
    ("letters", r"^[a-z]+$", LOWER, 0.065),
    ("LETTERS", r"^[A-Z]+$", UPPER, 0.065),
    ("Letters", r"^[A-Za-z]+$", UPPER + LOWER, 0.065),
)
GUARD_Z = 3.29
FDR = 0.01
MARK = "[SECRET]"
#: Elements of an array that one step of a running fold copies; code points of a chunk of text.
_CHUNK, _TEXT_CHUNK = 256, 4096


def let(value: Column, use) -> Column:
    """``use(value)`` with ``value`` evaluated once, however often ``use`` names it and wherever."""
    return F.get(F.transform(F.array(value), use), F.lit(0))


def running(values: Column, merge, zero: Column) -> Column:
    """Exclusive running folds of an array: element i is ``zero`` merged with all elements before i.

    In chunks of ``_CHUNK``: each chunk is folded once, the chunks' folds are run, and a chunk then runs from its start.
    Every array is bound once; a step copies at most a chunk (or one number a chunk).
    """
    empty = F.array().cast("array<bigint>")

    def inside(part: Column, start: Column) -> Column:
        begin = F.struct(empty.alias("out"), start.alias("now"))
        return F.aggregate(part, begin, lambda acc, x: F.struct(F.concat(acc.out, F.array(acc.now)).alias("out"), merge(acc.now, x).alias("now")), lambda acc: acc.out)

    def chunked(all_values: Column) -> Column:
        places = F.sequence(F.lit(0), F.greatest(F.floor((F.size(all_values) - 1) / _CHUNK).cast("int"), F.lit(0)))
        return F.transform(places, lambda c: F.slice(all_values, c * _CHUNK + 1, _CHUNK))

    return let(let(values, chunked), lambda parts: F.flatten(F.zip_with(parts, inside(F.transform(parts, lambda part: F.aggregate(part, zero, merge)), zero), inside)))


def with_matches(df: DataFrame, text_col: str, pattern: str, out: str) -> DataFrame:
    """Adds ``out``: array of (start, end, found) of all leftmost non-overlapping matches, in code points."""
    text, gaps, found = F.col(text_col), F.col(f"{out}_gaps"), F.col(f"{out}_found")
    df = df.withColumn(f"{out}_any", text.rlike(pattern))
    df = df.withColumns(
        {
            f"{out}_found": F.when(F.col(f"{out}_any"), F.regexp_extract_all(text, F.lit(pattern), F.lit(0))),
            f"{out}_gaps": F.when(F.col(f"{out}_any"), F.split(text, pattern, -1)),
        }
    )
    lengths = F.zip_with(F.slice(gaps, F.lit(1), F.size(found)), found, lambda g, m: (F.length(g) + F.length(m)).cast("long"))
    at = running(lengths, lambda total, x: total + x, F.lit(0).cast("long"))
    places = F.zip_with(F.arrays_zip(gaps.alias("gap"), found.alias("found")), at, lambda x, start: F.struct((start + F.length(x.gap)).alias("start"), x.found.alias("found")))
    spans = F.transform(F.filter(places, lambda x: x.found.isNotNull()), lambda x: F.struct(x.start.alias("start"), (x.start + F.length(x.found)).alias("end"), x.found.alias("found")))
    made = F.when(F.col(f"{out}_any"), spans)
    return df.withColumn(out, F.coalesce(made, F.array().cast("array<struct<start:bigint,end:bigint,found:string>>"))).drop(f"{out}_any", f"{out}_found", f"{out}_gaps")


def normal_cdf(z: Column) -> Column:
    """Logistic form of the normal law, within 2e-4; stays JVM-side."""
    return 1.0 / (1.0 + F.exp(-(1.5976 * z + 0.07056 * z * z * z)))


def evidence(token: Column) -> Column:
    """p-value of a token under 'ordinary text', 1 where it does not look random."""
    encoding = F.lit(None).cast("struct<alphabet:string,collision:double>")
    for _, form, alphabet, collision in reversed(ENCODINGS):
        encoding = F.when(token.rlike(form), F.struct(F.lit(alphabet).alias("alphabet"), F.lit(collision).alias("collision"))).otherwise(encoding)
    given = F.struct(encoding.alias("kind"), F.rtrim(token, F.lit("=")).alias("bare"))
    return let(given, lambda x: F.when(x.kind.isNull(), 1.0).otherwise(_battery(x.bare, x.kind.alphabet, x.kind.collision)))


def _battery(bare: Column, alphabet: Column, collision: Column) -> Column:
    """The three tests from sums over the token's symbols, taken in one pass; counts of symbols by how much longer the token is than without them."""
    size, half = F.length(alphabet).cast("double"), F.length(alphabet) / 2
    codes = F.transform(F.filter(F.split(bare, ""), lambda c: c != ""), lambda c: (F.position(c, alphabet) - 1).cast("double"))
    squares = F.aggregate(F.filter(F.split(alphabet, ""), lambda c: c != ""), F.lit(0.0), lambda a, c: a + F.pow((F.length(bare) - F.length(F.replace(bare, c, F.lit("")))).cast("double"), F.lit(2.0)))
    zero = F.lit(0.0)
    start = F.struct(*[zero.alias(k) for k in ("total", "squared", "above", "together", "changes")], F.lit(None).cast("double").alias("last"), F.lit(None).cast("double").alias("first"))

    def step(acc: Column, v: Column) -> Column:
        high, was = v >= half, acc.last >= half
        return F.struct(
            (acc.total + v).alias("total"),
            (acc.squared + v * v).alias("squared"),
            (acc.above + F.when(high, 1.0).otherwise(0.0)).alias("above"),
            (acc.together + F.coalesce(acc.last * v, zero)).alias("together"),
            (acc.changes + F.when(high != was, 1.0).otherwise(0.0)).alias("changes"),
            v.alias("last"),
            F.coalesce(acc.first, v).alias("first"),
        )

    def judge(s: Column) -> Column:
        n = F.length(bare).cast("double")
        chi, free = size * s.squares / n - n, size - 1
        fit = (F.pow(chi / free, F.lit(1 / 3)) - (1 - 2 / (9 * free))) / F.sqrt(2 / (9 * free))
        offset = n * (size * collision - 1)
        text_z = (chi - free - offset) / F.sqrt(2 * (free + 2 * offset))
        below = n - s.sums.above
        expected = 2 * s.sums.above * below / n + 1
        spread = F.sqrt((expected - 1) * (expected - 2) / (n - 1))
        runs_z = F.when(spread > 0, (s.sums.changes + 1 - expected) / spread).otherwise(F.lit(99.0))
        middle = s.sums.total / n
        variance = s.sums.squared - n * middle * middle
        serial = s.sums.together - middle * (2 * s.sums.total - s.sums.first - s.sums["last"]) + (n - 1) * middle * middle
        serial_z = F.when(variance > 0, serial / variance * F.sqrt(n)).otherwise(F.lit(99.0))
        return F.when((fit <= GUARD_Z) & (F.abs(runs_z) <= GUARD_Z) & (F.abs(serial_z) <= GUARD_Z), normal_cdf(text_z)).otherwise(F.lit(1.0))

    return let(F.struct(squares.alias("squares"), F.aggregate(codes, start, step).alias("sums")), judge)


def with_random(df: DataFrame, text_col: str, out: str, rate: float = FDR) -> DataFrame:
    """Adds ``out``: spans of tokens the battery keeps under the document's false-discovery rate."""
    df = with_matches(df, text_col, CANDIDATE, f"{out}_all")
    mean = F.aggregate(F.col(f"{out}_all"), F.lit(0.0), lambda a, s: a + F.length(s.found)) / F.size(f"{out}_all")
    scored = let(mean, lambda m: F.transform(F.col(f"{out}_all"), lambda s: F.struct(s.start.alias("start"), s.end.alias("end"), (evidence(s.found) * m / F.length(s.found)).alias("p"))))
    df = df.withColumn(f"{out}_scored", F.when(F.size(f"{out}_all") > 0, scored))

    def largest_within(ranked: Column) -> Column:
        return F.array_max(F.filter(F.transform(ranked, lambda p, i: F.when(p <= rate * (i + 1) / F.size(ranked), p)), lambda p: p.isNotNull()))

    df = df.withColumn(f"{out}_limit", F.when(F.size(f"{out}_scored") > 0, let(F.sort_array(F.transform(f"{out}_scored", lambda s: s.p)), largest_within)))
    kept = let(F.col(f"{out}_limit"), lambda limit: F.transform(F.filter(F.col(f"{out}_scored"), lambda s: s.p <= limit), lambda s: F.struct(s.start.alias("start"), s.end.alias("end"))))
    return df.withColumn(out, F.coalesce(kept, F.array().cast("array<struct<start:bigint,end:bigint>>"))).drop(f"{out}_all", f"{out}_scored", f"{out}_limit")


def scan(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """(row, text, ss_n_<kind>, ss_base, ss_spans): spans are sorted arrays of (start, kind_order, end); ``row`` holds the columns of ``docs``."""
    df = shared.packed(docs, text_col).withColumn("ss_text", F.coalesce(F.col(text_col), F.lit("")))
    for kind, pattern in (("assign", ASSIGN), ("access", ACCESS), ("hex", HEX)):
        df = with_matches(df, "ss_text", pattern, f"ss_{kind}")
    df = df.withColumn("ss_assign", F.filter("ss_assign", lambda s: F.length(F.regexp_extract(s.found, ASSIGN, 2)) >= SHORTEST_VALUE))
    df = with_random(df, "ss_text", "ss_random")

    def tagged(name: str, order: int) -> Column:
        return F.transform(f"ss_{name}", lambda s: F.struct(s.start.alias("start"), F.lit(order).alias("kind"), s.end.alias("end")))

    every = [tagged(kind, k) for k, kind in enumerate(KINDS)]
    counts = {f"ss_n_{kind}": F.size(f"ss_{kind}").cast("long") for kind in KINDS}
    return df.withColumns(counts | {"ss_base": F.sort_array(F.concat(*every[:3])), "ss_spans": F.sort_array(F.concat(*every))}).drop("ss_text", *[f"ss_{kind}" for kind in KINDS])


def joined(spans: Column) -> Column:
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.get(names, s.kind), s.start, s.end)), ",")


def redact(docs: DataFrame, mark: str = MARK) -> DataFrame:
    """``docs`` with every span of its text replaced by ``mark``; rows, columns and clean texts stay as they are."""
    found = scan(docs)

    def piece(chunks: Column, start: Column, end: Column) -> Column:
        """Code points ``start`` to ``end`` out of the text's chunks: never a walk over more than the chunks it touches."""
        first, last = F.floor(start / _TEXT_CHUNK).cast("int"), F.floor((end - 1) / _TEXT_CHUNK).cast("int")
        base = first.cast("long") * _TEXT_CHUNK
        return F.substring(F.array_join(F.slice(chunks, first + 1, last - first + 1), ""), (start - base + 1).cast("int"), (end - start).cast("int"))

    def cleaned(chunks: Column) -> Column:
        covered = running(F.transform("ss_spans", lambda s: s.end), lambda top, end: F.greatest(top, end), F.lit(0).cast("long"))
        kept = F.zip_with("ss_spans", covered, lambda s, at: F.when((s.end > at) & (s.start >= at), F.concat(F.when(s.start > at, piece(chunks, at, s.start)).otherwise(F.lit("")), F.lit(mark))).otherwise(F.lit("")))
        end, size = F.array_max(F.transform("ss_spans", lambda s: s.end)), F.length("text").cast("long")
        rest = let(F.struct(end.alias("end"), size.alias("size")), lambda x: F.when(x.end < x.size, piece(chunks, x.end, x.size)).otherwise(F.lit("")))
        return F.concat(F.array_join(kept, ""), rest)

    done = let(F.regexp_extract_all("text", F.lit(f"(?s).{{1,{_TEXT_CHUNK}}}"), F.lit(0)), cleaned)
    dirty = F.size("ss_spans") > 0
    found = found.withColumn("ss_done", F.when(dirty, done).otherwise(F.col("text")))
    made = {"text": F.col("ss_done")}
    if "n_chars" in docs.columns:
        made["n_chars"] = F.when(dirty, F.length("ss_done").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("row.n_chars"))
    return found.select(*[made.get(c, F.col("row").getField(c)).alias(c) for c in docs.columns])


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = scan(shared.table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select(
        "row.doc_id",
        F.col("ss_n_assign").alias("n_assign"),
        F.col("ss_n_access").alias("n_access"),
        F.col("ss_n_hex").alias("n_hex"),
        F.sha2(joined(F.col("ss_base")), 256).alias("base_sha256"),
        joined(F.col("ss_spans")).alias("spans"),
        F.col("ss_n_random").alias("n_random"),
    )
