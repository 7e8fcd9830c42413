"""Secret scans: fixed patterns plus two character Markov models compared by log-likelihood ratio (DataFrame functions only).

The base patterns find assignments, access keys and hex strings.  Tokens of key characters that no base span touches are
scored under a model of random strings and a model of ordinary identifiers, both of character pairs and trained from
labelled samples; tokens whose log-likelihood ratio passes the threshold, which grows with their length, become spans of
kind ``random``.

Positions are code points, end exclusive.  They come from pairing the matches of a pattern with the texts between them,
so whole texts are scanned inside the engine, without a user function.  The work is linear in a text's length: tokens are
scored from their own characters, and only those that pass are kept, in chunks.

Defined results: null text is the empty text (no spans); repeated rows are scanned alike; empty input gives empty output;
a class without samples has the uniform model; ties in position are listed by kind; other columns pass through, whatever
their names, since the caller's columns live in one struct.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Kinds in listing order, their patterns (group 2 of an assignment is its value) and least lengths.
ASSIGN = r"""([pP][aA][sS][sS][wW][oO][rR][dD]|[pP][aA][sS][sS][wW][dD]|[sS][eE][cC][rR][eE][tT]|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{16,}"
HEX = r"[0-9a-f]{24,}"
KINDS = ("assign", "access", "hex", "random")
LEAST_VALUE = 6

#: Tokens that the models judge: runs of at least this many key characters.
LEAST_TOKEN = 12
TOKEN = rf"(?<![A-Za-z0-9+/_=-])[A-Za-z0-9+/_=-]{{{LEAST_TOKEN},}}"
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-"
#: Weight, in counts, of the single-character model behind a pair's own counts.
BACK_OFF = 8.0
SPAN = "array<struct<start:int,rank:int,end:int>>"
#: Elements that a growing state may reach, and code points of a slice of text.
CHUNK = 64
SLICE = 4096


def _none() -> Column:
    return F.array().cast(SPAN)


def _grouped(df: DataFrame, column: str) -> DataFrame:
    """The array ``column`` (null where it has no elements) as an array of arrays of ``CHUNK`` elements.

    The engine copies the state of an aggregate over an array at every element.  A state that grows is kept to a chunk's
    length this way, and only one value a chunk is carried on, so the work stays near linear in a text's matches.
    """
    parts = F.transform(F.sequence(F.lit(0), F.floor((F.size(column) - 1) / CHUNK).cast("int")), lambda i: F.slice(column, i * CHUNK + 1, F.lit(CHUNK)))
    return df.withColumn(column, F.when(F.size(column) > 0, parts))


def add_spans(df: DataFrame, out: str, text: str, pattern: str, rank: int, value_group: int = 0, least: int = 0, keep=None) -> DataFrame:
    """Adds spans of the leftmost non-overlapping matches whose value has ``least`` characters and whose match passes ``keep``.

    Each step is a column of its own: an array expression inside a lambda would be evaluated for every element.
    """
    body = F.col(text)
    matches = F.regexp_extract_all(body, F.lit(pattern), F.lit(0))
    good = F.transform(matches, keep) if keep else F.transform(F.regexp_extract_all(body, F.lit(pattern), F.lit(value_group)), lambda v: F.length(v) >= least)
    # The text after the last match pairs with no match; its null flag keeps nothing.
    pairs = F.zip_with(F.split(body, pattern), matches, lambda b, m: F.struct(F.length(b).alias("gap"), F.coalesce(F.length(m), F.lit(0)).alias("len")))
    pairs = F.zip_with(pairs, good, lambda p, k: F.struct(p["gap"].alias("gap"), p["len"].alias("len"), F.coalesce(k, F.lit(False)).alias("keep")))
    df = _grouped(df.withColumn("_p", F.when(body.rlike(pattern), pairs)), "_p")

    def step(acc: Column, p: Column) -> Column:
        first, stop = acc["at"] + p["gap"], acc["at"] + p["gap"] + p["len"]
        one = F.array(F.struct(first.alias("start"), stop.alias("end")))
        return F.struct(stop.alias("at"), F.when(p["keep"], F.concat(acc["found"], one)).otherwise(acc["found"]).alias("found"))

    begin = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,end:int>>").alias("found"))
    df = df.withColumn("_p", F.transform("_p", lambda g: F.aggregate(g, begin, step)))
    df = df.withColumn("_o", F.aggregate("_p", F.array(F.lit(0)), lambda acc, g: F.concat(acc, F.array(F.element_at(acc, -1) + g["at"]))))
    moved = lambda g, i: F.transform(g["found"], lambda s: F.struct((s["start"] + F.get(F.col("_o"), i)).alias("start"), F.lit(rank).alias("rank"), (s["end"] + F.get(F.col("_o"), i)).alias("end")))
    return df.withColumn(out, F.coalesce(F.flatten(F.transform("_p", moved)), _none())).drop("_p", "_o")


def train(samples: DataFrame, text: str = "sample", label: str = "is_random") -> list[float]:
    """Log-likelihood ratios random : ordinary for each pair of characters, by counting pairs in labelled samples.

    A pair's probability backs off to that of its second character, which starts from one half of a count each; without
    samples of a class its model is uniform.  The table has len(ALPHABET)^2 entries however large the samples are, so it
    comes to the driver.
    """
    n = len(ALPHABET)
    clean = F.regexp_replace(text, r"[^A-Za-z0-9+/_=-]", "")
    pairs = F.transform(F.sequence(F.lit(1), F.length("s") - 1), lambda i: F.substring(F.col("s"), i, F.lit(2)))
    counts = (
        samples.select(F.col(label).cast("boolean").alias("r"), clean.alias("s")).where(F.length("s") >= 2)
        .select("r", F.explode(pairs).alias("pair")).groupBy("r", "pair").agg(F.count("*").alias("n")).collect()
    )
    models = {}
    for kind in (True, False):
        table = [[0.0] * n for _ in range(n)]
        for row in counts:
            if row["r"] == kind:
                table[ALPHABET.index(row["pair"][0])][ALPHABET.index(row["pair"][1])] += row["n"]
        second = [sum(table[a][b] for a in range(n)) + 0.5 for b in range(n)]
        whole = sum(second)
        models[kind] = [[(table[a][b] + BACK_OFF * second[b] / whole) / (sum(table[a]) + BACK_OFF) for b in range(n)] for a in range(n)]
    return [math.log(models[True][a][b]) - math.log(models[False][a][b]) for a in range(n) for b in range(n)]


def score(token: Column, model: list[float]) -> Column:
    """Log-likelihood ratio of a token of ALPHABET characters: one pass over its characters."""
    table = F.split(F.lit(",".join(repr(x) for x in model)), ",").cast("array<double>")  # folded into one constant
    places = F.transform(F.split(token, ""), _place)
    before = F.concat(F.array(F.lit(None).cast("int")), places)  # the first character has no pair, nor has the empty one after the last
    ratios = F.zip_with(before, places, lambda a, b: F.get(table, a * len(ALPHABET) + b))
    return F.aggregate(ratios, F.lit(0.0), lambda acc, x: acc + F.coalesce(x, F.lit(0.0)))


def _place(c: Column) -> Column:
    """Index of a character in ALPHABET, by code ranges."""
    code = F.ascii(c)
    return (
        F.when(code.between(65, 90), code - 65).when(code.between(97, 122), code - 71).when(code.between(48, 57), code + 4)
        .when(code == 43, 62).when(code == 47, 63).when(code == 95, 64).when(code == 61, 65).when(code == 45, 66)
    )


def with_spans(docs: DataFrame, model: list[float] | None, threshold: float = 16.0, per_pair: float = 1.0) -> DataFrame:
    """Adds to ``_row, _text`` the spans (start, rank, end) per base kind, ``_base`` and ``_all``, sorted by start, then kind.

    A token counts as random when its ratio exceeds ``threshold`` and ``per_pair`` times its number of pairs.
    """
    df = docs.withColumn("_body", F.coalesce("_text", F.lit("")))
    for kind, (pattern, group, least) in enumerate(((ASSIGN, 2, LEAST_VALUE), (ACCESS, 0, 0), (HEX, 0, 0))):
        df = add_spans(df, "_" + KINDS[kind], "_body", pattern, kind, group, least)
    df = df.withColumn("_base", F.sort_array(F.concat("_assign", "_access", "_hex")))
    if model is None:
        return df.withColumn("_all", F.col("_base"))
    # Capitals alone carry no more than small letters do: a token without small letters is scored as if it were in them.
    cased = lambda m: F.when(m.rlike("[a-z]"), m).otherwise(F.lower(m))
    passes = lambda m: score(cased(m), model) > F.greatest(F.lit(threshold), (F.length(m) - 1) * F.lit(per_pair))
    df = add_spans(df, "_token", "_body", TOKEN, 3, keep=passes)
    free = lambda s: ~F.exists("_base", lambda b: (b["start"] < s["end"]) & (b["end"] > s["start"]))
    found = F.when((F.size("_token") > 0) & (F.size("_base") > 0), F.filter("_token", free)).otherwise(F.col("_token"))
    return df.withColumn("_all", F.sort_array(F.concat("_base", found))).drop("_token")


def listed(spans: Column) -> Column:
    """kind:start:end, comma-joined."""
    kinds = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.get(kinds, s["rank"]), s["start"].cast("string"), s["end"].cast("string"))), ",")


def labelled_samples(docs: DataFrame, id_col: str = "doc_id", text: str = "text", sample_docs: int = 2000) -> DataFrame:
    """Labelled samples from about ``sample_docs`` documents (documented bound), chosen by a hash of the id.

    Random strings: the values that the base patterns find, and per document three draws in the alphabets that keys come
    in (base 64, hexadecimal in capitals, base 32 digits and letters), made from hashes of the id.  Ordinary identifiers:
    the words outside base matches, and what programs and sites make of words: joined by dashes, underscores, slashes and
    capitals, with counters, dates, sizes, versions and ruled lines.
    """
    every = max(1, docs.count() // sample_docs)
    some = docs.where(F.pmod(F.xxhash64(id_col), F.lit(every)) == 0).select(F.col(id_col).cast("string").alias("_row"), F.col(text).alias("_text"))
    some = with_spans(some, None)
    values = some.select(F.explode("_base").alias("s"), "_body").select(F.substring(F.col("_body"), F.col("s.start") + 1, F.col("s.end") - F.col("s.start")).alias("v"), "s.rank")
    found = values.select(F.when(F.col("rank") == 0, F.regexp_extract("v", ASSIGN, 2)).otherwise(F.col("v")).alias("sample"))
    bits = lambda k: F.unhex(F.sha2(F.concat_ws(":", F.lit(k), F.coalesce("_row", F.lit("")), F.md5("_body")), 256))
    drawn = F.array(F.base64(bits("a")), F.translate(F.base64(bits("b")), "+/", "-_"), F.hex(bits("c")), F.translate(F.upper(F.base64(bits("d"))), "+/=", "AKZ"))
    random = found.unionByName(some.select(F.explode(drawn).alias("sample"))).withColumn("is_random", F.lit(True))

    rest = F.regexp_replace(F.regexp_replace(F.regexp_replace("_body", ASSIGN, " "), ACCESS, " "), HEX, " ")
    plain = some.select(F.regexp_extract_all(rest, F.lit("[A-Za-z_-]{3,}"), F.lit(0)).alias("w"), F.abs(F.xxhash64("_row", "_body")).alias("h"))
    word = lambda i: F.get(F.col("w"), i.cast("int"))
    number = lambda salt, k: F.pmod(F.xxhash64("h", F.lit(salt)), F.lit(k))
    date = lambda mark: F.concat_ws(mark, (1990 + number("y", 45)).cast("string"), F.lpad((1 + number("m", 12)).cast("string"), 2, "0"), F.lpad((1 + number("d", 28)).cast("string"), 2, "0"))
    a, b, c, e = (word(F.pmod(F.col("h") + k, F.greatest(F.size("w"), F.lit(1)))) for k in range(4))
    n = number("n", 10_000).cast("string")
    made = F.array(
        F.concat_ws("_", a, b, c, n), F.concat(a, F.lit("/"), date("/"), F.lit("/"), b, F.lit("-"), c), F.concat(date("-"), F.lit("-to-"), date("-"), F.lit("-"), a),
        F.concat(F.lower(a), F.initcap(b), F.initcap(c), n), F.concat_ws("_", a, b, F.concat_ws("x", number("s", 2000).cast("string"), number("t", 2000).cast("string")), e),
        F.concat(a, F.lit("-"), b, F.lit("-v"), number("v", 20).cast("string"), F.lit("-"), n), F.concat_ws("_", F.upper(a), F.upper(b), n), F.concat(F.lit("/"), a, F.lit("/"), b, F.lit("/"), c, F.lit("-"), e, F.lit("_"), n),
        F.concat(date(""), F.lit("_"), F.lpad(n, 6, "0"), F.lit("_"), a), F.concat(F.initcap(a), F.initcap(b), F.initcap(c), F.initcap(e)),
        F.concat(*[F.concat(a, F.repeat(F.lit(x), 12)) for x in "-=_+/"]),
    )
    # The made ones weigh about as much as the words themselves: one set for every 32 words.
    made = plain.where("size(w) >= 4").select(F.col("w"), F.explode(F.transform(F.sequence(F.lit(0), F.floor(F.size("w") / 32).cast("int")), lambda k: F.col("h") + 4 * k)).alias("h")).select(F.explode(made).alias("sample"))
    ordinary = plain.select(F.explode("w").alias("sample")).unionByName(made).withColumn("is_random", F.lit(False))
    return random.unionByName(ordinary)


def scan(docs: DataFrame, keep: list[str], model: list[float], text: str = "text", **options) -> DataFrame:
    """``keep`` columns with counts per base kind, the digest of the base spans and all spans as text."""
    found = with_spans(docs.select(F.struct(*[F.col(f"`{c}`") for c in keep]).alias("_row"), F.col(f"`{text}`").alias("_text")), model, **options)
    return found.select(
        *[F.col("_row")[c].alias(c) for c in keep],
        F.size("_assign").cast("long").alias("n_assign"),
        F.size("_access").cast("long").alias("n_access"),
        F.size("_hex").cast("long").alias("n_hex"),
        F.sha2(listed(F.col("_base")), 256).alias("base_sha256"),
        listed(F.col("_all")).alias("spans"),
    )


def add_cuts(df: DataFrame, spans: str, out: str) -> DataFrame:
    """Adds the texts between merged spans, but for the last one, as (from, to): overlapping spans are one."""
    df = _grouped(df.withColumn("_s", F.col(spans)), "_s")
    # Within a chunk: how far the spans before each one reach; then how far the chunks before reach.
    step = lambda acc, s: F.concat(acc, F.array(F.greatest(F.element_at(acc, -1), s["end"])))
    df = df.withColumn("_r", F.transform("_s", lambda g: F.aggregate(g, F.array(F.lit(0)), step)))
    df = df.withColumn("_o", F.aggregate("_r", F.array(F.lit(0)), lambda acc, r: F.concat(acc, F.array(F.greatest(F.element_at(acc, -1), F.element_at(r, -1))))))
    # A list of reaches has one more element than its chunk, whose pair has no start.
    gap = lambda s, r, i: F.struct(F.greatest(r, F.get(F.col("_o"), i)).alias("from"), s["start"].alias("to"))
    gaps = F.transform("_s", lambda g, i: F.zip_with(g, F.get(F.col("_r"), i), lambda s, r: gap(s, r, i)))
    df = df.withColumn(out, F.filter(F.flatten(gaps), lambda p: p["to"].isNotNull() & (p["to"] >= p["from"])))
    return df.withColumn(out + "_end", F.element_at("_o", -1)).drop("_s", "_r", "_o")


def redact(docs: DataFrame, model: list[float], text: str = "text", mark: str = "[secret]", **options) -> DataFrame:
    """The documents with every span replaced by ``mark`` (overlapping spans once); texts without spans stay as they are."""
    columns = docs.columns
    found = with_spans(docs.select(F.struct(*[F.col(f"`{c}`") for c in columns]).alias("_row"), F.col(f"`{text}`").alias("_text")), model, **options)
    found = add_cuts(found, "_all", "_cut")
    # Pieces are cut from slices of the text: finding a place in a long text takes time in proportion to the place.
    slices = F.transform(F.sequence(F.lit(0), F.floor(F.length("_body") / SLICE).cast("int")), lambda i: F.substring(F.col("_body"), i * SLICE + 1, F.lit(SLICE)))
    found = found.withColumn("_slices", F.when(F.col("_cut").isNotNull(), slices))

    def piece(a: Column, b: Column) -> Column:
        i, j = F.floor(a / SLICE).cast("int"), F.floor(b / SLICE).cast("int")
        one = lambda k: F.get(F.col("_slices"), k)
        over = F.concat(F.substring(one(i), a % SLICE + 1, F.lit(SLICE)), F.array_join(F.slice("_slices", i + 2, F.greatest(j - i - 1, F.lit(0))), ""), F.substring(one(j), F.lit(1), b % SLICE))
        return F.when(i == j, F.substring(one(i), a % SLICE + 1, b - a)).otherwise(over)

    pieces = F.transform("_cut", lambda p: F.concat(piece(p["from"], p["to"]), F.lit(mark)))
    clean = F.concat(F.array_join(pieces, ""), piece(F.col("_cut_end"), F.length("_body")))
    found = found.withColumn("_clean", F.when(F.col("_cut").isNotNull(), clean).otherwise(F.col("_text")))
    return found.select(*[F.col("_clean").alias(c) if c == text else F.col("_row")[c].alias(c) for c in columns])
