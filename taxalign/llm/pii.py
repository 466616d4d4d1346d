"""Personal data: high-recall candidates scored by boosted trees, in DataFrame operations only.

Base kinds (email, ip, card, phone) are found by pattern and check. The other candidates
are proposed by loose patterns, may overlap, and are scored by gradient-boosted trees over
their format and the words around them. The trees are fitted on the driver to a bounded,
generated sample (:data:`SAMPLE` rows), a threshold per kind is taken from held-out rows
after Platt scaling, and the trees run as SQL expressions.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Base patterns. Possessive repeats and the guard in front change no match, but
#: keep the time linear on long runs: a match begins where a run begins or the last match ended.
EMAIL = r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
IP = r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++"
CARD = r"[0-9](?:[ -]?[0-9])++"
PHONE = r"\+[0-9][ ().0-9-]+[0-9]"

#: Loose patterns of the proposing generators.
PROPOSALS = {
    "secret": r"(?<![A-Za-z0-9_/+=-])[A-Za-z0-9_/+-]{16,200}={0,2}(?![A-Za-z0-9_/+=-])",
    "local": r"(?<![0-9A-Za-z+.-])\(?[0-9]{2,4}\)?[ .-][0-9]{3,4}(?:[ .-][0-9]{3,4}){0,2}(?![0-9A-Za-z])",
    "person_id": r"(?<![0-9A-Za-z.-])[0-9]{3}[ -][0-9]{2}[ -][0-9]{4}(?![0-9A-Za-z-])",
    "hidden_email": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]{1,64} ?[(\[]at[)\]] ?[A-Za-z0-9-]{1,63}(?: ?[(\[]dot[)\]] ?[A-Za-z0-9-]{1,63}){1,6}",
    "account": r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){3,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])",
}
KINDS = ["email", "ip", "card", "phone", *PROPOSALS]

#: Words before a candidate that speak for personal data.
CUES = r"phone|tel|call|mobile|fax|ssn|social|mail|contact|iban|account|key|token|secret|passw|pwd|auth|id\b"

#: Code points looked at before a candidate.
CONTEXT = 24
#: Generated labelled rows; the fit needs no more on larger inputs.
SAMPLE = 3000
ROUNDS = 24
RATE = 0.3
PRECISION = 0.97
#: Elements handled by one inner sum, so that long arrays stay far from quadratic time.
CHUNK = 400


def _starts(sizes: Column) -> Column:
    """Exclusive running sums of an array of lengths."""
    zero = F.lit(0).cast("long")

    def piece(k: Column) -> Column:
        before = F.aggregate(F.slice(sizes, F.lit(1), k * CHUNK), zero, lambda a, x: a + x)
        empty = F.array().cast("array<long>")
        own = F.slice(sizes, k * CHUNK + 1, F.lit(CHUNK))
        state = F.struct(before.alias("at"), empty.alias("out"))
        step = lambda a, x: F.struct((a["at"] + x).alias("at"), F.array_append(a["out"], a["at"]).alias("out"))
        return F.aggregate(own, state, step)["out"]

    last = F.floor((F.size(sizes) - 1) / CHUNK).cast("int")
    return F.when(F.size(sizes) > 0, F.flatten(F.transform(F.sequence(F.lit(0), last), piece))).otherwise(
        F.array().cast("array<long>")
    )


def _found(df: DataFrame, name: str, pattern: str, needs: Column) -> DataFrame:
    """Adds ``name array<struct<s, e, m>>``: matches with their places in code points."""
    none = F.array().cast("array<string>")
    hits, gaps, at = f"{name}_hits", f"{name}_gaps", f"{name}_at"
    df = df.withColumn(hits, F.when(needs, F.regexp_extract_all("text", F.lit(pattern), F.lit(0))).otherwise(none))
    df = df.withColumn(
        gaps,
        F.when(F.size(hits) > 0, F.transform(F.split("text", pattern), lambda g: F.char_length(g).cast("long"))).otherwise(
            F.array().cast("array<long>")
        ),
    )
    df = df.withColumn(at, F.when(F.size(hits) > 0, _starts(F.zip_with(hits, F.slice(gaps, F.lit(1), F.size(hits)), lambda h, g: F.char_length(h) + g))).otherwise(F.array().cast("array<long>")))
    spans = F.transform(
        hits,
        lambda h, i: F.struct(
            (F.get(at, i) + F.get(gaps, i)).alias("s"),
            (F.get(at, i) + F.get(gaps, i) + F.char_length(h)).alias("e"),
            h.alias("m"),
        ),
    )
    return df.withColumn(name, spans).drop(hits, gaps, at)


def _digits(m: Column) -> Column:
    return F.regexp_replace(m, "[^0-9]", "")


def _part_ok(p: Column) -> Column:
    bare = F.regexp_replace(p, "^0+", "")
    return (F.char_length(bare) < 3) | ((F.char_length(bare) == 3) & (bare <= "255"))


def _base(df: DataFrame) -> DataFrame:
    df = _found(df, "email", EMAIL, F.contains("text", F.lit("@")))
    df = _found(df, "ip", IP, F.contains("text", F.lit(".")))
    df = _found(df, "card", CARD, F.lit(True))
    df = _found(df, "phone", PHONE, F.contains("text", F.lit("+")))
    ip = F.filter("ip", lambda x: F.forall(F.split(x["m"], r"\."), _part_ok))
    card = F.filter(
        "card",
        lambda x: F.char_length(_digits(x["m"])).between(16, 19) & F.call_function("luhn_check", _digits(x["m"])),
    )
    phone = F.filter("phone", lambda x: F.char_length(_digits(x["m"])).between(8, 15))
    return df.withColumn("ip", ip).withColumn("card", card).withColumn("phone", phone)


FEATURES = ["kind", "length", "digits", "letters", "upper", "cases", "seps", "cue", "assigned", "quoted", "glued"]


def _features(x: Column, kind: int) -> Column:
    """Format and context of a candidate ``struct<s, e, m, before>`` as an array of doubles."""
    m, before = x["m"], x["before"]
    n = F.char_length(m).cast("double")
    digits = F.char_length(_digits(m)).cast("double")
    upper = F.char_length(F.regexp_replace(m, "[^A-Z]", "")).cast("double")
    lower = F.char_length(F.regexp_replace(m, "[^a-z]", "")).cast("double")
    flag = lambda c: F.when(c, 1.0).otherwise(0.0)
    return F.array(
        F.lit(float(kind)),
        n,
        digits / n,
        (upper + lower) / n,
        upper / n,
        flag((upper > 0) & (lower > 0)),
        F.char_length(F.regexp_replace(m, "[A-Za-z0-9]", "")).cast("double"),
        flag(F.lower(before).rlike(CUES)),
        flag(before.rlike(r"[=:]\s*[\"']?$")),
        flag(before.rlike(r"[\"']$")),
        flag(before.rlike(r"[^\s\"'(=:,;]$")),
    )


def _proposed(df: DataFrame) -> DataFrame:
    for k, (name, pattern) in enumerate(PROPOSALS.items()):
        needs = F.contains("text", F.lit("at")) if name == "hidden_email" else F.lit(True)
        df = _found(df, f"p_{name}", pattern, needs)
        df = df.withColumn(f"p_{name}", F.transform(f"p_{name}", _with_context))
        df = df.withColumn(f"p_{name}", F.transform(f"p_{name}", _described(k)))
    return df


def _with_context(x: Column) -> Column:
    start = F.greatest(x["s"] - CONTEXT, F.lit(0)).cast("int") + 1
    before = F.substr("text", start, F.least(x["s"], F.lit(CONTEXT)).cast("int"))
    return F.struct(x["s"].alias("s"), x["e"].alias("e"), x["m"].alias("m"), before.alias("before"))


def _described(k: int):
    def one(x: Column) -> Column:
        return F.struct(x["s"].alias("s"), x["e"].alias("e"), F.lit(k + 4).alias("kind"), _features(x, k).alias("f"))

    return one


def _placed(kind: int):
    def one(x: Column) -> Column:
        return F.struct(F.lit(kind).alias("kind"), x["s"].alias("s"), x["e"].alias("e"))

    return one


class Trees:
    """Gradient boosting of depth-two trees for the logistic loss, fitted to a small sample."""

    def __init__(self, x: np.ndarray, y: np.ndarray, rounds: int = ROUNDS, rate: float = RATE):
        self.base = math.log((y.sum() + 1) / (len(y) - y.sum() + 1))
        self.trees: list[tuple] = []
        margin = np.full(len(y), self.base)
        for _ in range(rounds):
            p = 1 / (1 + np.exp(-margin))
            tree = self._grow(x, y - p, p * (1 - p), rate)
            self.trees.append(tree)
            margin += self._leaf(tree, x)

    @staticmethod
    def _cut(x: np.ndarray, g: np.ndarray, h: np.ndarray) -> tuple[float, int, float]:
        """(gain, feature, threshold) of the best single cut."""
        best = (0.0, 0, float("inf"))
        whole = g.sum() ** 2 / (h.sum() + 1)
        for f in range(x.shape[1]):
            for t in np.unique(np.quantile(x[:, f], np.linspace(0.05, 0.95, 19))) if len(x) else []:
                left = x[:, f] <= t
                gain = g[left].sum() ** 2 / (h[left].sum() + 1) + g[~left].sum() ** 2 / (h[~left].sum() + 1) - whole
                if gain > best[0] + 1e-9:
                    best = (float(gain), f, float(t))
        return best

    def _grow(self, x: np.ndarray, g: np.ndarray, h: np.ndarray, rate: float) -> tuple:
        value = lambda m: float(rate * g[m].sum() / (h[m].sum() + 1))
        _, f, t = self._cut(x, g, h)
        left = x[:, f] <= t
        out = [f, t]
        for side in (left, ~left):
            _, f2, t2 = self._cut(x[side], g[side], h[side])
            low = side & (x[:, f2] <= t2)
            out.append((f2, t2, value(low), value(side & ~low)))
        return tuple(out)

    @staticmethod
    def _leaf(tree: tuple, x: np.ndarray) -> np.ndarray:
        f, t, a, b = tree
        one = lambda n: np.where(x[:, n[0]] <= n[1], n[2], n[3])
        return np.where(x[:, f] <= t, one(a), one(b))

    def margin(self, x: np.ndarray) -> np.ndarray:
        return self.base + sum(self._leaf(t, x) for t in self.trees)

    def column(self, f: Column) -> Column:
        """The margin as an expression over an array of features."""

        def test(k: int, t: float, low: Column, high: Column) -> Column:
            return high if t == -math.inf else low if t == math.inf else F.when(f[k] <= t, low).otherwise(high)

        total = F.lit(self.base)
        for k, t, a, b in self.trees:
            total = total + test(k, t, test(a[0], a[1], F.lit(a[2]), F.lit(a[3])), test(b[0], b[1], F.lit(b[2]), F.lit(b[3])))
        return total


def training_texts(spark: SparkSession, rows: int = SAMPLE) -> DataFrame:
    """``text, kind, label``: generated lines, each with one candidate that is personal data or not."""
    h = lambda k: F.expr(f"conv(substr(md5(concat(id, '/{k}')), 1, 8), 16, 10)").cast("long")
    hexes = lambda k, n: F.substring(F.sha2(F.concat("id", F.lit(f"/{k}")), 256), 1, n)
    num = lambda k, n: F.lpad((h(k) % 10**n).cast("string"), n, "0")
    pick = lambda k, *words: F.element_at(F.array(*[F.lit(w) for w in words]), (h(k) % len(words) + 1).cast("int"))
    letters = F.translate(hexes("m", 12), "0123456789", "qZxRtYuPlK")
    strong = F.concat(F.substring(letters, 1, 6), hexes("s", 14), F.upper(hexes("u", 6)))
    filler = pick("w", "in the text ", "and then ", "for that one ", "list of ", "as shown ", "version ", "page ")
    local = F.concat(F.lit("("), num("a", 3), F.lit(") "), num("b", 3), F.lit("-"), num("c", 4))
    dotted = F.concat(num("a", 3), pick("sep", "-", ".", " "), num("b", 3), pick("sep", "-", ".", " "), num("c", 4))
    iban = F.concat(F.upper(F.translate(hexes("cc", 2), "0123456789", "QWRTYUIOPL")), num("a", 2), num("b", 8), num("c", 8), num("d", 2))
    plain = pick("p", "internationalisation_of_words", "well-known-long-compound-name", "path/to/some/folder/of/files", "----------------------------", "================", "Straßenverkehrsordnungsgesetz")
    label = (h("y") % 2).cast("int")
    kind = (h("k") % 5).cast("int")
    cue = lambda *w: pick("cue", *w)
    yes = (
        F.when(kind == 0, F.concat(cue("api_key", "token", "secret", "password", "auth"), pick("q", ' = "', ": ", "="), F.when(h("v") % 2 == 0, strong).otherwise(hexes("v", 32)), F.lit(" ")))
        .when(kind == 1, F.concat(cue("phone ", "tel. ", "call ", "mobile: ", "fax "), F.when(h("v") % 2 == 0, local).otherwise(dotted)))
        .when(kind == 2, F.concat(cue("ssn ", "social number ", "id ", "ssn: "), num("a", 3), F.lit("-"), num("b", 2), F.lit("-"), num("c", 4)))
        .when(kind == 3, F.concat(cue("mail ", "write to ", "contact "), F.substring(letters, 1, 6), pick("o", " (at) ", "[at]", " [at] "), F.substring(letters, 3, 5), pick("o", " (dot) ", "[dot]", " [dot] "), F.lit("com")))
        .otherwise(F.concat(cue("iban ", "account ", "pay to ", ""), iban))
    )
    no = (
        F.when(kind == 0, F.concat(filler, F.when(h("v") % 3 == 0, hexes("v", 40)).otherwise(plain)))
        .when(kind == 1, F.concat(filler, num("a", 4), F.lit("-"), num("b", 4)))
        .when(kind == 2, F.concat(filler, num("a", 3), F.lit(" "), num("b", 2), F.lit(" "), num("c", 4)))
        .when(kind == 3, F.concat(filler, F.lit("x (at) y (dot) z")))
        .otherwise(F.concat(filler, F.lit("AB12 CDEF GHIJ KLMN")))
    )
    return spark.range(rows).select(
        F.concat(filler, F.when(label == 1, yes).otherwise(no), F.lit(" and so on.")).alias("text"), kind.alias("kind"), label.alias("label"), "id"
    )


_MODELS: dict[int, tuple] = {}


def model(spark: SparkSession, rows: int = SAMPLE) -> tuple[Trees, tuple[float, float], list[float]]:
    """(trees, Platt slope and shift, probability threshold per proposed kind), fitted once a process."""
    if rows in _MODELS:
        return _MODELS[rows]
    df = _proposed(training_texts(spark, rows))
    every = F.concat(*[F.col(f"p_{n}") for n in PROPOSALS])
    got = df.select("id", "kind", "label", F.explode(every).alias("c")).where(F.col("c.kind") == F.col("kind") + 4)
    got = got.select("id", "kind", "label", F.col("c.f").alias("f")).orderBy("id", "f").collect()
    x, y = np.array([r.f for r in got]), np.array([float(r.label) for r in got])
    kind, held = np.array([r.kind for r in got]), np.array([r.id % 3 == 0 for r in got])
    trees = Trees(x[~held], y[~held])
    margin = trees.margin(x[held])
    slope, shift = 1.0, 0.0
    for _ in range(200):  # Platt scaling by plain gradient steps
        p = 1 / (1 + np.exp(-(slope * margin + shift)))
        slope -= 0.05 * float(np.mean((p - y[held]) * margin))
        shift -= 0.5 * float(np.mean(p - y[held]))
    p = 1 / (1 + np.exp(-(slope * margin + shift)))
    limits = []
    for k in range(len(PROPOSALS)):
        own, truth = p[kind[held] == k], y[held][kind[held] == k]
        # the least score from which on the held-out rows are precise enough
        good = [float(t) for t in np.unique(own) if t >= 0.5 and truth[own >= t].mean() >= PRECISION]
        limits.append(min([*good, 0.999]))
    _MODELS[rows] = (trees, (slope, shift), limits)
    return _MODELS[rows]


def detect(docs: DataFrame, rows: int = SAMPLE) -> DataFrame:
    """``docs`` with ``spans array<struct<kind, s, e>>`` by kind and start; other columns unchanged,
    but for one of that name, which is replaced.

    Places are code points, the end is exclusive. Every base match stays. A proposed span is
    kept if its calibrated probability reaches the threshold of its kind and no base span and
    no better proposed span overlaps it. Null and empty texts have none; repeated rows get the
    same spans each.
    """
    names = [c for c in docs.columns if c != "spans"]
    return _detected(docs, rows).select(*[F.col("row")[c].alias(c) for c in names], "spans")


def _detected(docs: DataFrame, rows: int) -> DataFrame:
    """``row struct, text, spans``: whole rows of ``docs`` beside their spans."""
    trees, (slope, shift), limits = model(docs.sparkSession, rows)
    names = docs.columns
    df = docs.select(F.struct(*names).alias("row"), F.coalesce("text", F.lit("")).alias("text"))
    df = _proposed(_base(df))
    kept = F.concat(*[F.col(f"p_{n}") for n in PROPOSALS])
    df = df.withColumn("proposed", kept)
    scored = F.transform(
        "proposed",
        lambda c: F.struct(
            (1 / (1 + F.exp(-(slope * trees.column(c["f"]) + shift)))).alias("p"), c["s"].alias("s"), c["e"].alias("e"), c["kind"].alias("kind")
        ),
    )
    df = df.withColumn("scored", scored)
    limit_of = F.array(*map(F.lit, limits))
    df = df.withColumn("scored", F.filter("scored", lambda c: c["p"] >= F.element_at(limit_of, c["kind"] - 3)))
    base = F.concat(*[F.transform(k, _placed(i)) for i, k in enumerate(KINDS[:4])])
    df = df.withColumn("base", F.array_sort(base))
    clear = F.filter("scored", lambda c: ~F.exists("base", lambda b: (b["s"] < c["e"]) & (c["s"] < b["e"])))
    df = df.withColumn("clear", clear)
    best = F.filter(
        "clear",
        lambda c: ~F.exists(
            "clear",
            lambda o: (o["s"] < c["e"]) & (c["s"] < o["e"]) & (F.struct(o["p"], -o["s"], o["e"], -o["kind"]) > F.struct(c["p"], -c["s"], c["e"], -c["kind"])),
        ),
    )
    added = F.transform(best, lambda c: F.struct(c["kind"].alias("kind"), c["s"].alias("s"), c["e"].alias("e")))
    return df.select("row", "text", F.concat("base", F.array_sort(added)).alias("spans"))


def redact(docs: DataFrame) -> DataFrame:
    """``docs`` with every found span replaced by its kind in angle brackets; columns unchanged.

    Overlapping spans are replaced together, under the kind that begins first. ``n_chars``,
    where present, follows the new text; a null text stays null.
    """
    names = docs.columns
    df = _detected(docs, SAMPLE)
    ordered = F.array_sort(F.transform("spans", lambda x: F.struct(x["s"].alias("s"), x["e"].alias("e"), x["kind"].alias("kind"))))
    label = F.array(*[F.lit(f"<{k}>") for k in KINDS])
    start = F.struct(F.lit(0).cast("long").alias("at"), F.array().cast("array<string>").alias("out"))
    fold = F.aggregate(
        ordered,
        start,
        lambda a, x: F.when(x["s"] < a["at"], F.struct(F.greatest(a["at"], x["e"]).alias("at"), a["out"].alias("out"))).otherwise(
            F.struct(
                x["e"].alias("at"),
                F.concat(
                    a["out"],
                    F.array(F.substr("text", (a["at"] + 1).cast("int"), (x["s"] - a["at"]).cast("int")), F.element_at(label, x["kind"] + 1)),
                ).alias("out"),
            )
        ),
    )
    df = df.withColumn("fold", F.when(F.size("spans") > 0, fold))
    clean = F.when(
        F.size("spans") > 0,
        F.concat(F.array_join("fold.out", ""), F.substr("text", (F.col("fold.at") + 1).cast("int"), F.char_length("text"))),
    ).otherwise(F.col("row.text"))
    df = df.withColumn("clean", clean)
    fresh = {"text": F.col("clean")}
    if "n_chars" in names:
        fresh["n_chars"] = F.coalesce(F.char_length("clean").cast("long"), F.col("row.n_chars"))
    return df.select(*[fresh.get(c, F.col("row")[c]).alias(c) for c in names])


def digest(docs: DataFrame) -> DataFrame:
    """The contract's columns from :func:`detect`."""
    label = F.array(*map(F.lit, KINDS))
    text = lambda spans: F.array_join(
        F.transform(spans, lambda x: F.concat_ws(":", F.element_at(label, x["kind"] + 1), x["s"].cast("string"), x["e"].cast("string"))), ","
    )
    count = lambda k: F.size(F.filter("spans", lambda x: x["kind"] == k)).cast("long")
    found = detect(docs.select("doc_id", "text"))
    return found.select(
        "doc_id",
        *[count(i).alias(f"n_{k}") for i, k in enumerate(KINDS[:4])],
        F.sha2(text(F.filter("spans", lambda x: x["kind"] < 4)), 256).alias("base_sha256"),
        text(F.col("spans")).alias("spans"),
    )
