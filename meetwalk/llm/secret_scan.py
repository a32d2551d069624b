"""Scans for secrets: three patterns, and a randomness test battery for everything else.

Long tokens get the alphabet of the encoding that their characters suggest. Three tests ask
whether the token could be drawn at random from it: chi-squared uniformity over classes of the
alphabet, the number of runs above and below the middle, and the correlation of neighbours. A token
that one of them rejects is structured. Of the others some are structured too, short ones above all,
so a second p-value says how likely a structured token is to look so random: names and words keep to
one kind of character longer, and have more vowels, than random strings. It is the chance of as many
changes of kind (upper, lower, digit, sign) and as few vowels under bounds that structured tokens
stay within. Over the tokens of a document a step-up procedure that weighs them by length bounds
the share of structured tokens among those reported. DataFrame functions only, all within a row.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from meetwalk.llm.common import table, text_of

#: Fixed patterns of the base kinds, in the order in which they are listed.
ASSIGN = (
    r"([pP][aA][sS][sS][wW][oO][rR][dD]|[pP][aA][sS][sS][wW][dD]|[sS][eE][cC][rR][eE][tT]|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY])"
    r"""["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
)
#: Runs are matched to their end, so a match that is too short hides none that is long enough; the lengths can stand in the pattern.
ACCESS = r"AKIA[A-Z0-9]{16,}"
HEX = r"[0-9a-f]{24,}"
ASSIGN_VALUE = 6
TOKEN = r"[A-Za-z0-9+/_=-]{20,}"
KINDS = ("assign", "access", "hex", "random")
#: Alphabets by encoding, in the order of their symbols.
DIGITS, UPPER, LOWER = "0123456789", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Classes of neighbouring symbols for the uniformity test, and the level at which the battery rejects a token as random.
CLASSES = 8
LEVEL = 0.01
#: Share of structured tokens among the reported ones.
RATE = 0.02
#: Bounds for structured tokens: changes of kind between neighbours where both cases occur, where one
#: does beside signs (paths, names with strokes), and elsewhere; and vowels among letters.
CHANGES_MIXED, CHANGES_SIGNS, CHANGES_PLAIN, VOWELS = 0.36, 0.22, 0.14, 0.34
#: Matches that are placed together: an array that grows by one match at a time is copied each time.
TOGETHER = 256

_SPAN = "array<struct<start:int,kind:int,stop:int>>"


def _located(text: Column, pattern: str, value_group: int | None = None) -> Column:
    """All matches in order: array of (start, stop, value), in code points. The pieces between
    matches and the matches alternate, so their lengths add up to the places."""
    pieces, found = F.split(text, pattern, -1), F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    value = found if value_group is None else F.regexp_extract_all(text, F.lit(pattern), F.lit(value_group))
    zipped = F.arrays_zip(F.slice(pieces, F.lit(1), F.size(found)).alias("gap"), found.alias("hit"), value.alias("value"))
    none = F.expr("cast(array() as array<struct<start:int,stop:int,value:string>>)")
    wide = lambda x: F.length(x["gap"]) + F.length(x["hit"])

    def placed(some: Column, at: Column) -> Column:
        """Places of some matches, the first of which has at code points before its gap."""
        return F.aggregate(
            some,
            F.struct(at.alias("at"), none.alias("out")),
            lambda acc, x: F.struct(
                (acc["at"] + wide(x)).alias("at"),
                F.concat(acc["out"], F.array(F.struct((acc["at"] + F.length(x["gap"])).alias("start"), (acc["at"] + wide(x)).alias("stop"), x["value"].alias("value")))).alias("out"),
            ),
        )["out"]

    groups = F.transform(F.sequence(F.lit(0), F.floor((F.size(found) - 1) / TOGETHER).cast("int")), lambda k: F.slice(zipped, k * TOGETHER + 1, F.lit(TOGETHER)))
    widths = F.transform(groups, lambda g: F.aggregate(g, F.lit(0), lambda acc, x: acc + wide(x)))
    starts = F.aggregate(widths, F.struct(F.lit(0).alias("at"), F.expr("cast(array() as array<int>)").alias("out")), lambda acc, w: F.struct((acc["at"] + w).alias("at"), F.concat(acc["out"], F.array(acc["at"])).alias("out")))["out"]
    several = F.flatten(F.transform(F.arrays_zip(groups.alias("g"), starts.alias("at")), lambda p: placed(p["g"], p["at"])))
    return F.when(text.rlike(pattern), F.when(F.size(found) > TOGETHER, several).otherwise(placed(zipped, F.lit(0)))).otherwise(none)


def _normal_tail(z: Column) -> Column:
    """P(Z > |z|) for a standard normal Z, by the rational approximation of the error function."""
    a = F.abs(z)
    t = 1 / (1 + 0.2316419 * a)
    poly = t * (0.319381530 + t * (-0.356563782 + t * (1.781477937 + t * (-1.821255978 + t * 1.330274429))))
    return F.exp(-a * a / 2) * 0.3989422804014327 * poly


def _alphabet(s: Column) -> Column:
    return (
        F.when(s.rlike("^[0-9a-f]+$"), DIGITS + "abcdef")
        .when(s.rlike("^[0-9A-F]+$"), DIGITS + "ABCDEF")
        .when(s.rlike("^[A-Z2-7]+$") & s.rlike("[2-7]"), UPPER + "234567")
        .when(s.rlike("^[0-9a-z]+$"), LOWER + DIGITS)
        .when(s.rlike("^[0-9A-Z]+$"), UPPER + DIGITS)
        .when(s.rlike("^[0-9A-Za-z]+$"), UPPER + LOWER + DIGITS)
        .when(s.rlike("[_-]"), UPPER + LOWER + DIGITS + "-_")
        .otherwise(UPPER + LOWER + DIGITS + "+/")
    )


def _sum(values: Column, of) -> Column:
    return F.aggregate(values, F.lit(0.0), lambda acc, x: acc + of(x))


def _upper_z(count: Column, n: Column, share: Column) -> Column:
    """Standard score of a binomial count, for P(X >= count)."""
    return (count - 0.5 - n * share) / F.sqrt(F.greatest(n * share * (1 - share), F.lit(1e-9)))


def _upper(z: Column) -> Column:
    return F.when(z > 0, _normal_tail(z)).otherwise(1 - _normal_tail(z))


def _kinds_of(body: Column) -> Column:
    return F.translate(body, UPPER + LOWER + DIGITS + "+/-_=", "U" * 26 + "L" * 26 + "D" * 10 + "S" * 5)


def _with(items: Column, **more) -> Column:
    """items, structs, with more fields, each a function of the struct: what several later fields
    need is worked out once an item, for an expression written twice is evaluated twice."""
    return F.transform(items, lambda t: F.struct(t["start"].alias("start"), t["stop"].alias("stop"), *[of(t).alias(name) for name, of in more.items()]))


def _p_values(tokens: Column) -> Column:
    """tokens (start, stop, s) with p: of a structured token, or 1 where the battery rejects that
    the token is random. The battery's own is that of the least of its three, corrected for being
    the least; the other combines changes of kind and vowels by the law of a product of two p-values."""
    freedom = CLASSES - 1.0
    same = lambda *names: {k: (lambda t, k=k: t[k]) for k in names}
    first = _with(
        tokens,
        body=lambda t: t["s"]["body"],
        x=lambda t: t["s"]["x"],
        size=lambda t: t["s"]["size"],
        n=lambda t: F.size(t["s"]["x"]).cast("double"),
        pairs=lambda t: F.arrays_zip(F.slice(t["s"]["x"], F.lit(1), F.size(t["s"]["x"]) - 1).alias("a"), F.slice(t["s"]["x"], F.lit(2), F.size(t["s"]["x"]) - 1).alias("b")),
    )
    second = _with(
        first,
        **same("body", "x", "n", "pairs"),
        # uniformity over classes; runs above and below the middle; correlation of neighbours
        counts=lambda t: F.transform(F.sequence(F.lit(0), F.lit(CLASSES - 1)), lambda k: F.size(F.filter(t["x"], lambda v: F.floor(v * CLASSES / t["size"]) == k)).cast("double")),
        high=lambda t: F.size(F.filter(t["x"], lambda v: v * 2 >= t["size"])).cast("double"),
        runs=lambda t: 1.0 + F.size(F.filter(t["pairs"], lambda q: (q["a"] * 2 >= t["size"]) != (q["b"] * 2 >= t["size"]))),
        mid=lambda t: _sum(t["x"], lambda v: v.cast("double")) / t["n"],
        kinds=lambda t: _kinds_of(t["body"]),
        letters=lambda t: F.length(F.regexp_replace(t["body"], "[^A-Za-z]", "")).cast("double"),
        vowels=lambda t: F.length(F.regexp_replace(t["body"], "[^AEIOUaeiou]", "")).cast("double"),
    )
    third = _with(
        second,
        **same("n", "runs", "letters"),
        chi=lambda t: _sum(t["counts"], lambda o: (o - t["n"] / CLASSES) * (o - t["n"] / CLASSES) / (t["n"] / CLASSES)),
        mean=lambda t: 2 * t["high"] * (t["n"] - t["high"]) / t["n"] + 1,
        spread=lambda t: _sum(t["x"], lambda v: (v - t["mid"]) * (v - t["mid"])),
        lag=lambda t: _sum(t["pairs"], lambda q: (q["a"] - t["mid"]) * (q["b"] - t["mid"])),
        z_changes=lambda t: _upper_z(
            (F.length(F.regexp_replace(t["kinds"], "U+|L+|D+|S+", "x")) - 1).cast("double"),
            (F.length(t["body"]) - 1).cast("double"),
            F.when(t["kinds"].contains("L") & t["kinds"].contains("U"), F.lit(CHANGES_MIXED)).when(t["kinds"].contains("S"), F.lit(CHANGES_SIGNS)).otherwise(F.lit(CHANGES_PLAIN)),
        ),
        z_vowels=lambda t: _upper_z(t["letters"] - t["vowels"], t["letters"], F.lit(1 - VOWELS)),
    )
    fourth = _with(
        third,
        **same("spread", "letters", "z_changes", "z_vowels"),
        var=lambda t: (t["mean"] - 1) * (t["mean"] - 2) / (t["n"] - 1),
        z_chi=lambda t: (F.pow(t["chi"] / freedom, F.lit(1 / 3)) - (1 - 2 / (9 * freedom))) / (2 / (9 * freedom)) ** 0.5,
        z_runs=lambda t: (t["runs"] - t["mean"]) / F.sqrt(F.greatest((t["mean"] - 1) * (t["mean"] - 2) / (t["n"] - 1), F.lit(1e-9))),
        z_serial=lambda t: (t["lag"] / F.greatest(t["spread"], F.lit(1e-9)) * t["n"] + 1) / F.sqrt(t["n"]),
    )
    fifth = _with(
        fourth,
        random=lambda t: 1
        - F.pow(
            1
            - F.least(
                _upper(t["z_chi"]),
                F.when(t["var"] <= 0, F.lit(0.0)).otherwise(2 * _normal_tail(t["z_runs"])),
                F.when(t["spread"] <= 0, F.lit(0.0)).otherwise(2 * _normal_tail(t["z_serial"])),
            ),
            F.lit(3.0),
        ),
        joint=lambda t: F.greatest(_upper(t["z_changes"]) * F.when(t["letters"] > 0, _upper(t["z_vowels"])).otherwise(F.lit(1.0)), F.lit(1e-300)),
    )
    return _with(fifth, p=lambda t: F.when(t["random"] >= LEVEL, t["joint"] * (1 - F.log(t["joint"]))).otherwise(F.lit(1.0)))


def _symbols(token: Column) -> Column:
    """(x, size): the numbers of a token's symbols in its alphabet, padding left out."""
    body = F.regexp_replace(token, "=+$", "")
    alphabet = _alphabet(body)
    numbers = F.transform(F.filter(F.split(body, ""), lambda c: F.length(c) > 0), lambda c: F.call_function("locate", c, alphabet) - 1)
    return F.struct(F.filter(numbers, lambda v: v >= 0).alias("x"), F.length(alphabet).alias("size"), body.alias("body"))


def _as_kind(matches: str, kind: int) -> Column:
    return F.transform(matches, lambda m: F.struct(m["start"].alias("start"), F.lit(kind).alias("kind"), m["stop"].alias("stop")))


def _n_of(kind: int) -> Column:
    return F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long")


def scan(docs: DataFrame) -> DataFrame:
    """One row per row of docs: doc_id, base and extra, arrays of (start, kind, stop) in order of
    start and kind, in code points, stop exclusive. A null text counts as empty: no span. Null and
    repeated ids make no difference; other columns are not read. Tokens that a base span overlaps
    are not tested again."""
    text = F.col("text")
    rows = docs.select("doc_id", text_of(docs).alias("text"))
    rows = rows.select(
        "doc_id",
        F.filter(_located(text, ASSIGN, 2), lambda m: F.length(m["value"]) >= ASSIGN_VALUE).alias("assign"),
        _located(text, ACCESS).alias("access"),
        _located(text, HEX).alias("hex"),
        _located(text, TOKEN).alias("token"),
    )
    spans = [_as_kind(name, k) for k, name in enumerate(KINDS[:3])]
    rows = rows.withColumn("base", F.sort_array(F.concat(*spans)))
    free = F.filter("token", lambda t: ~F.exists("base", lambda b: (b["start"] < t["stop"]) & (t["start"] < b["stop"])))
    rows = rows.select("doc_id", "base", F.transform(free, lambda t: F.struct(t["start"].alias("start"), t["stop"].alias("stop"), _symbols(t["value"]).alias("s"))).alias("tested"))
    rows = rows.withColumn("tested", _p_values(F.filter("tested", lambda t: F.size(t["s"]["x"]) >= CLASSES)))
    # Step-up over the document's tokens: p-values divided by length over mean length. What all
    # tokens need is repeated beside them: inside a lambda it would be worked out for each.
    n = F.size("tested")
    rows = rows.withColumn("scale", F.aggregate("tested", F.lit(0.0), lambda acc, t: acc + (t["stop"] - t["start"])) / F.greatest(n, F.lit(1)))
    rows = rows.withColumn("tested", F.zip_with("tested", F.array_repeat("scale", n), lambda t, scale: F.struct(t["start"].alias("start"), t["stop"].alias("stop"), (t["p"] * scale / (t["stop"] - t["start"])).alias("p"))))
    levels = F.transform(F.array_repeat(F.lit(RATE) / F.greatest(n, F.lit(1)), n), lambda r, i: r * (i + 1))
    bar = F.array_max(F.zip_with(F.array_sort(F.transform("tested", lambda t: t["p"])), levels, lambda p, level: F.when(p <= level, p)))
    rows = rows.withColumn("bars", F.array_repeat(F.coalesce(bar, F.lit(-1.0)), n))
    low = F.filter(F.zip_with("tested", "bars", lambda t, bar: F.when(t["p"] <= bar, t)), lambda t: t.isNotNull())
    extra = F.transform(low, lambda t: F.struct(t["start"].alias("start"), F.lit(3).alias("kind"), t["stop"].alias("stop")))
    return rows.select("doc_id", "base", extra.cast(_SPAN).alias("extra"))


def _written(spans: Column) -> Column:
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.element_at(names, s["kind"] + 1), s["start"].cast("string"), s["stop"].cast("string"))), ",")


def op4_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = scan(table(spark, sf_dir, "documents"))
    counts = [_n_of(k).alias(f"n_{name}") for k, name in enumerate(KINDS[:3])]
    return found.select("doc_id", *counts, F.sha2(_written(F.col("base")), 256).alias("base_sha256"), _written(F.sort_array(F.concat("base", "extra"))).alias("spans"))


def oracle_sql() -> str:
    """The query in SQL: the same patterns and tests over list functions."""
    quote = lambda p: "'" + p.replace("'", "''") + "'"

    def located(kind: int, pattern: str, group: int, keep: str = "true") -> str:
        p = quote(pattern)
        return (
            f"SELECT doc_id, {kind} AS kind, list_sum(list_transform(gaps[1:i], lambda s: length(s))) + coalesce(list_sum(list_transform(hits[1:i - 1], lambda s: length(s))), 0) AS start, length(hits[i]) AS n, vals[i] AS value "
            f"FROM (SELECT doc_id, string_split_regex(t, {p}) AS gaps, regexp_extract_all(t, {p}, 0) AS hits, regexp_extract_all(t, {p}, {group}) AS vals, unnest(generate_series(1, len(regexp_extract_all(t, {p}, 0)))) AS i FROM d) WHERE {keep}"
        )

    tail = lambda z: f"exp(-pow(abs({z}), 2) / 2) * 0.3989422804014327 * (1 / (1 + 0.2316419 * abs({z}))) * (0.319381530 + (1 / (1 + 0.2316419 * abs({z}))) * (-0.356563782 + (1 / (1 + 0.2316419 * abs({z}))) * (1.781477937 + (1 / (1 + 0.2316419 * abs({z}))) * (-1.821255978 + (1 / (1 + 0.2316419 * abs({z}))) * 1.330274429))))"
    above = lambda count, n, share: f"(CASE WHEN {count} - 0.5 - {n} * {share} > 0 THEN {{0}} ELSE 1 - {{0}} END)".format(tail(f"(({count} - 0.5 - {n} * {share}) / sqrt(greatest({n} * {share} * (1 - {share}), 1e-9)))"))
    letters, freedom = UPPER + LOWER + DIGITS, CLASSES - 1.0
    names = "[" + ", ".join(f"'{k}'" for k in KINDS) + "]"
    written = f"string_agg(({names})[kind + 1] || ':' || start::BIGINT || ':' || stop::BIGINT, ',' ORDER BY start, kind)"
    return rf"""
WITH d AS MATERIALIZED (SELECT doc_id, coalesce(text, '') AS t FROM documents),
base AS MATERIALIZED (SELECT doc_id, kind, start, start + n AS stop FROM (
  {located(0, ASSIGN, 2, f"length(vals[i]) >= {ASSIGN_VALUE}")} UNION ALL {located(1, ACCESS, 0)} UNION ALL {located(2, HEX, 0)})),
token AS (SELECT doc_id, start, start + n AS stop, value FROM ({located(3, TOKEN, 0)}) k
  WHERE NOT EXISTS (SELECT 1 FROM base b WHERE b.doc_id = k.doc_id AND b.start < k.start + k.n AND k.start < b.stop)),
body AS (SELECT *, regexp_replace(value, '=+$', '') AS s FROM token),
alpha AS (SELECT *, CASE WHEN regexp_full_match(s, '[0-9a-f]+') THEN '{DIGITS}abcdef' WHEN regexp_full_match(s, '[0-9A-F]+') THEN '{DIGITS}ABCDEF'
  WHEN regexp_full_match(s, '[A-Z2-7]+') AND regexp_matches(s, '[2-7]') THEN '{UPPER}234567' WHEN regexp_full_match(s, '[0-9a-z]+') THEN '{LOWER}{DIGITS}' WHEN regexp_full_match(s, '[0-9A-Z]+') THEN '{UPPER}{DIGITS}'
  WHEN regexp_full_match(s, '[0-9A-Za-z]+') THEN '{letters}'
  WHEN regexp_matches(s, '[_-]') THEN '{letters}-_' ELSE '{letters}+/' END AS a FROM body),
sym AS (SELECT doc_id, start, stop, s, length(a) AS size, list_filter(list_transform(string_split(s, ''), lambda c: instr(a, c) - 1), lambda v: v >= 0) AS x FROM alpha),
one AS (SELECT *, len(x)::DOUBLE AS n, len(list_filter(x, lambda v: v * 2 >= size))::DOUBLE AS high, list_sum(x) / len(x) AS mid FROM sym WHERE len(x) >= {CLASSES}),
two AS (SELECT *, list_sum(list_transform(range(0, {CLASSES}), lambda k: pow(len(list_filter(x, lambda v: floor(v * {CLASSES} / size) = k)) - n / {CLASSES}, 2) / (n / {CLASSES}))) AS chi,
  1 + list_sum(list_transform(range(1, len(x)), lambda i: CASE WHEN (x[i] * 2 >= size) <> (x[i + 1] * 2 >= size) THEN 1 ELSE 0 END)) AS runs, 2 * high * (n - high) / n + 1 AS mean,
  list_sum(list_transform(x, lambda v: pow(v - mid, 2))) AS spread, list_sum(list_transform(range(1, len(x)), lambda i: (x[i] - mid) * (x[i + 1] - mid))) AS lag FROM one),
three AS (SELECT *, (pow(chi / {freedom}, 1.0 / 3) - (1 - 2 / (9 * {freedom}))) / sqrt(2 / (9 * {freedom})) AS zc, (mean - 1) * (mean - 2) / (n - 1) AS var,
  (lag / greatest(spread, 1e-9) * n + 1) / sqrt(n) AS zs FROM two),
four AS (SELECT *, (runs - mean) / sqrt(greatest(var, 1e-9)) AS zr FROM three),
five AS (SELECT doc_id, start, stop, s, 1 - pow(1 - least(CASE WHEN zc > 0 THEN {tail("zc")} ELSE 1 - {tail("zc")} END, CASE WHEN var <= 0 THEN 0 ELSE 2 * {tail("zr")} END, CASE WHEN spread <= 0 THEN 0 ELSE 2 * {tail("zs")} END), 3) AS random FROM four),
six AS (SELECT *, length(regexp_replace(translate(s, '{UPPER}{LOWER}{DIGITS}+/-_=', '{"U" * 26}{"L" * 26}{"D" * 10}SSSSS'), 'U+|L+|D+|S+', 'x', 'g')) - 1.0::DOUBLE AS changes, length(s) - 1.0::DOUBLE AS gaps,
  CASE WHEN regexp_matches(s, '[a-z]') AND regexp_matches(s, '[A-Z]') THEN {CHANGES_MIXED}::DOUBLE WHEN regexp_matches(s, '[^0-9A-Za-z]') THEN {CHANGES_SIGNS}::DOUBLE ELSE {CHANGES_PLAIN}::DOUBLE END AS may,
  length(regexp_replace(s, '[^A-Za-z]', '', 'g'))::DOUBLE AS letters, length(regexp_replace(s, '[^AEIOUaeiou]', '', 'g'))::DOUBLE AS vowels, {1 - VOWELS}::DOUBLE AS others FROM five),
seven AS (SELECT *, greatest({above("changes", "gaps", "may")} * CASE WHEN letters > 0 THEN {above("(letters - vowels)", "letters", "others")} ELSE 1 END, 1e-300) AS joint FROM six),
eight AS (SELECT doc_id, start, stop, CASE WHEN random >= {LEVEL} THEN joint * (1 - ln(joint)) ELSE 1 END AS p FROM seven),
weighed AS (SELECT *, p * sum(stop - start) OVER w / (count(*) OVER w * (stop - start)) AS q, count(*) OVER w AS m FROM eight WINDOW w AS (PARTITION BY doc_id)),
ranked AS (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY q) AS rank FROM weighed),
barred AS (SELECT *, coalesce(max(q) FILTER (q <= {RATE} * rank / m) OVER (PARTITION BY doc_id), -1) AS bar FROM ranked),
every AS (SELECT * FROM base UNION ALL SELECT doc_id, 3, start, stop FROM barred WHERE q <= bar),
b AS (SELECT doc_id, count(*) FILTER (kind = 0) AS a, count(*) FILTER (kind = 1) AS c, count(*) FILTER (kind = 2) AS h, {written} AS s FROM base GROUP BY doc_id),
e AS (SELECT doc_id, {written} AS s FROM every GROUP BY doc_id)
SELECT d.doc_id, coalesce(a, 0) AS n_assign, coalesce(c, 0) AS n_access, coalesce(h, 0) AS n_hex, sha256(coalesce(b.s, '')) AS base_sha256, coalesce(e.s, '') AS spans
FROM d LEFT JOIN b USING (doc_id) LEFT JOIN e USING (doc_id)
"""
