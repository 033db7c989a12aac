"""Personal data by candidate gradient boosting, in DataFrame functions only.

High-recall generators propose spans that may overlap: the four base patterns, which always stay, and
looser ones (telephone numbers without a plus, spelled-out addresses, other groups of digits, IPv6
addresses).  Boosted trees give each loose candidate a score from its format and its context; scores
are calibrated on held-out examples, and each kind has the lowest threshold that keeps its calibrated
precision.  Of loose spans that pass, those that overlap a base span or a better one are dropped.

The trees are fitted on a fixed set of made-up examples (`examples`, a few hundred sentences, seeded),
whose candidates and features come from the very expressions that read the corpus.  Fitted
trees become CASE expressions, so the corpus is read in one pass without a shuffle.

Places are code points, end exclusive.  Null or empty text: no spans.  Empty table: no rows.
Null ids and repeated rows: each row is judged by itself.  Very long texts are read whole; n spans of a text cost
n log n (running sums and maxima are taken by doubling, overlaps by a sorted sweep, pieces of text from short chunks).
"""

from __future__ import annotations

import json
import random
from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import runtime

KINDS = ("email", "ip", "card", "phone")

# The base patterns, written for a matcher that backtracks (a run of characters is entered
# at its start only, and never given back), which finds the same spans in linear time.
EMAIL = r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
IP = r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}"
CARD = r"[0-9](?:[ -]?[0-9]){11,}+"
PHONE = r"\+[0-9][ ().0-9-]+[0-9]"
IP_PARTS = r"^(?:0*(?:25[0-5]|2[0-4][0-9]|[01]?[0-9]?[0-9])(?:\.|$)){4}$"

LOOSE_PHONE = r"(?<![0-9A-Za-z+.,-])(?:\([0-9]{2,4}\) ?|[0-9]{2,5}[ ./-])(?:[0-9]{2,5}[ ./-]){0,4}[0-9]{2,8}(?![0-9A-Za-z]|[.,][0-9])"
LOOSE_EMAIL = r"(?i)(?<![A-Z0-9._%+-])[A-Z0-9._%+-]{2,64}+ ?(?:\(at\)|\[at\]|\{at\}| at |@) ?[A-Z0-9-]{2,63}+(?: ?(?:\(dot\)|\[dot\]|\{dot\}| dot |\.) ?[A-Z0-9-]{2,24}+){1,3}"
LOOSE_CARD = r"(?<![0-9A-Za-z.,])[0-9]{4}(?:[ .-]?[0-9]{4}){2}[ .-]?[0-9]{1,7}(?![0-9A-Za-z])"
LOOSE_IP = r"(?<![0-9A-Za-z:])(?:[0-9A-Fa-f]{1,4}:{1,2}){3,7}[0-9A-Fa-f]{1,4}(?![0-9A-Za-z:])"

SPAN = "array<struct<start:int,kind:int,end:int,found:string>>"
CONTEXT = 32


def _digits(x: Column) -> Column:
    return F.regexp_replace(x, "[^0-9]", "")


def _base_ok(kind: str, x: Column) -> Column:
    n = F.length(_digits(x))
    if kind == "ip":
        return x.rlike(IP_PARTS)
    if kind == "card":
        return n.between(12, 19) & F.call_function("luhn_check", _digits(x))
    if kind == "phone":
        return n.between(9, 15)
    return F.lit(True)


def _base_test(kind: str):
    return lambda x: _base_ok(kind, x["found"])


def _of_kind(k: int):
    return lambda x: x["kind"] == k


def _none() -> Column:
    return F.array().cast(SPAN)


def _running(values: Column, join) -> Column:
    """Running totals of an array under an associative function, by doubling the reach: n log n steps."""
    n = F.size(values)

    def double(acc: Column, k: Column) -> Column:
        reach = F.call_function("shiftleft", F.lit(1), k)
        return F.transform(acc, lambda v, i: F.when(i >= reach, join(F.get(acc, i - reach), v)).otherwise(v))

    rounds = F.sequence(F.lit(0), F.ceil(F.log2(n)).cast("int") - 1)
    return F.when(n > 1, F.aggregate(rounds, values, double)).otherwise(values)


def _before(run: Column, first: int) -> Column:
    """Running totals as they stood before each element."""
    return F.concat(F.array(F.lit(first)), F.slice(run, 1, F.size(run) - 1))


def _located(found: str, ends: str, kind: int) -> Column:
    """Spans of the matches in column `found`, from where each ends."""

    def span(hit: Column, end: Column) -> Column:
        return F.struct((end - F.length(hit)).alias("start"), F.lit(kind).alias("kind"), end.alias("end"), hit.alias("found"))

    return F.zip_with(found, ends, span)


CHUNK = 512


def _chunks(text: str) -> Column:
    """The text in pieces of CHUNK code points, so that a place in it is found without counting from its start."""
    return F.regexp_extract_all(text, F.lit(f"(?s).{{1,{CHUNK}}}"), F.lit(0))


def _piece(text: str, chunks: str, start: Column, length: Column) -> Column:
    """The code points of a text from a place on: out of two neighbouring chunks if they hold them."""
    at = F.floor(start / CHUNK).cast("int")
    two = F.concat(F.coalesce(F.get(chunks, at), F.lit("")), F.coalesce(F.get(chunks, at + 1), F.lit("")))
    near = F.substring(two, start - at * CHUNK + 1, length)
    return F.when(length <= 0, F.lit("")).when(length <= CHUNK, near).otherwise(F.substring(F.col(text), start + 1, length))


GENERATORS = (
    ("email", EMAIL, "@"),
    ("ip", IP, "."),
    ("card", CARD, None),
    ("phone", PHONE, "+"),
    ("loose_email", LOOSE_EMAIL, None),
    ("loose_ip", LOOSE_IP, ":"),
    ("loose_card", LOOSE_CARD, None),
    ("loose_phone", LOOSE_PHONE, None),
)


def candidates(docs: DataFrame) -> DataFrame:
    """docs with `base` (spans that stay) and `loose` (spans that the trees judge).  docs has _text."""
    hits = []
    for name, pattern, sign in GENERATORS:
        found = F.regexp_extract_all("_text", F.lit(pattern), F.lit(0))
        if sign:
            found = F.when(F.contains("_text", F.lit(sign)), found).otherwise(F.array().cast("array<string>"))
        hits.append(found.alias(f"_{name}"))
    seen = docs.select("*", *hits)
    ways = []
    for name, pattern, _ in GENERATORS:
        hit = F.col(f"_{name}")
        # what lies between matches gives their places
        way = F.zip_with(F.slice(F.split("_text", pattern, -1), 1, F.size(hit)), hit, lambda gap, x: F.length(gap) + F.length(x))
        ways.append(F.when(F.size(hit) > 0, way).otherwise(F.array().cast("array<int>")).alias(f"_w_{name}"))
    # each step is a column of its own: an expression that is used several times is computed once
    seen = seen.select("*", *ways)
    seen = seen.select("*", *[_running(F.col(f"_w_{name}"), lambda a, b: a + b).alias(f"_e_{name}") for name, _, _ in GENERATORS])
    spans = [_located(f"_{name}", f"_e_{name}", k % 4).cast(SPAN).alias(f"_s_{name}") for k, (name, _, _) in enumerate(GENERATORS)]
    placed = seen.select(*docs.columns, *spans)
    base = F.concat(*[F.filter(f"_s_{kind}", _base_test(kind)) for kind in KINDS])
    loose = F.concat(*[F.col(f"_s_loose_{kind}") for kind in KINDS])
    both = placed.select(*docs.columns, F.sort_array(base).alias("base"), F.sort_array(loose).alias("_loose"))
    own = F.transform("base", lambda x: F.struct(x["start"].alias("at"), F.lit(0).alias("side"), x["end"].alias("end"), x.alias("span")))
    other = F.transform("_loose", lambda x: F.struct(x["start"].alias("at"), F.lit(1).alias("side"), x["end"].alias("end"), x.alias("span")))
    needed = (F.size("base") > 0) & (F.size("_loose") > 0)
    line = F.when(needed, F.sort_array(F.concat(own, other)))
    lined = both.select("*", line.alias("_line"))
    return lined.select(*docs.columns, "base", F.when(F.col("_line").isNotNull(), _free("_line")).otherwise(F.col("_loose")).alias("loose"))


def _free(line: str) -> Column:
    """Of base (side 0) and loose (side 1) spans in order of their starts, the loose ones that overlap no base span.

    A base span that starts no later overlaps if the furthest end so far lies behind the loose one's start; one that
    starts later, if the next start lies before the loose one's end.
    """
    reach = _running(F.transform(line, lambda x: F.when(x["side"] == 0, x["end"]).otherwise(F.lit(-1))), F.greatest)
    ahead = F.reverse(_running(F.reverse(F.transform(line, lambda x: F.when(x["side"] == 0, x["at"]).otherwise(F.lit(2**31 - 1)))), F.least))
    seen = F.zip_with(F.arrays_zip(F.col(line).alias("x"), reach.alias("reach")), ahead, lambda z, near: F.struct(z["x"].alias("x"), z["reach"].alias("reach"), near.alias("ahead")))
    ok = F.filter(seen, lambda z: (z["x"]["side"] == 1) & (z["reach"] <= z["x"]["at"]) & (z["ahead"] >= z["x"]["end"]))
    return F.transform(ok, lambda z: z["x"]["span"])


# -- features ------------------------------------------------------------------------------------------

CUES = (
    r"(?i)(?:tel|phone|fax|mobil|call|cell|whatsapp|handy|ruf)[a-zé]*[.:]?[^0-9A-Za-z]{0,4}(?:\w{1,6} ){0,2}\W{0,3}$",
    r"(?i)(?:card|visa|credit|master|amex|karte|carte|tarjeta|payment|iban)\w*\W{0,4}(?:\w{1,8} ){0,2}\W{0,3}$",
    r"(?i)(?:mail|contact|write|reach|kontakt|correo|courriel)\w*\W{0,4}(?:\w{1,8} ){0,2}\W{0,3}$",
    r"(?i)(?:ip|server|host|address|addr|ping|ipv6)\W{0,4}(?:\w{1,8} ){0,2}\W{0,3}$",
    r"(?i)(?:order|invoice|isbn|version|page|date|no|nr|ref|chapter|id|ticket|serial|line|score|year|from|between)\W{0,4}(?:\w{1,8} ){0,1}\W{0,3}$",
)
FEATURES = ("kind", "digits", "length", "groups", "dots", "dashes", "paren", "marked", "luhn", "issuer", "date", "first_group", "last_group", "hex", "cue_phone", "cue_card", "cue_mail", "cue_ip", "cue_other", "line_start", "at_sign", "colons")


def _feature_columns(x: Column, before: Column) -> list[Column]:
    """Numbers from the span's format and from what stands before it."""
    found, digits = x["found"], _digits(x["found"])
    one = lambda c: c.cast("double")
    groups = F.regexp_extract_all(found, F.lit("[0-9]+"), F.lit(0))
    return [
        one(x["kind"]),
        one(F.length(digits)),
        one(F.length(found)),
        one(F.size(groups)),
        one(F.length(F.regexp_replace(found, "[^.]", ""))),
        one(F.length(F.regexp_replace(found, "[^-]", ""))),
        one(F.contains(found, F.lit("("))),
        one(found.rlike(r"(?i)[(\[{](?:at|dot)[)\]}]")),
        one((F.length(digits) >= 2) & F.coalesce(F.call_function("luhn_check", digits), F.lit(False))),
        one(digits.rlike("^(?:4|5[1-5]|3[47]|6(?:011|5))")),
        one(found.rlike(r"^(?:[0-9]{1,2}[./-][0-9]{1,2}[./-](?:19|20)?[0-9]{2}|(?:19|20)[0-9]{2}[./ -][0-9]{1,2}[./ -][0-9]{1,2})(?:$|[ /-])")),
        one(F.length(F.coalesce(F.try_element_at(groups, F.lit(1)), F.lit("")))),
        one(F.length(F.coalesce(F.try_element_at(groups, F.lit(-1)), F.lit("")))),
        one(found.rlike("[A-Fa-f]")),
        *[one(before.rlike(cue)) for cue in CUES],
        one(before.rlike(r"(?:^|\n)\s*$")),
        one(F.contains(found, F.lit("@"))),
        one(F.length(F.regexp_replace(found, "[^:]", ""))),
    ]


def _with_features(df: DataFrame) -> DataFrame:
    """`loose` as structs of the span and the array of its features."""

    def with_context(x: Column) -> Column:
        low = F.greatest(x["start"] - CONTEXT, F.lit(0))
        return F.struct(x.alias("span"), _piece("_text", "_chunks", low, x["start"] - low).alias("before"))

    def one(x: Column) -> Column:
        return F.struct(x["span"].alias("span"), F.array(*_feature_columns(x["span"], x["before"])).alias("f"))

    cut = df.withColumn("_chunks", F.when(F.size("loose") > 0, _chunks("_text")).otherwise(F.array().cast("array<string>")))
    return cut.withColumn("loose", F.transform("loose", with_context)).drop("_chunks").withColumn("loose", F.transform("loose", one))


# -- boosted trees ---------------------------------------------------------------------------------------


class BoostedTrees:
    """Gradient boosting of small regression trees for the log-odds of a label."""

    def __init__(self, trees: int = 40, depth: int = 3, rate: float = 0.25, least: int = 8):
        self.trees, self.depth, self.rate, self.least = trees, depth, rate, least
        self.start, self.grown = 0.0, []

    def _grow(self, x: np.ndarray, g: np.ndarray, h: np.ndarray, rows: np.ndarray, depth: int):
        leaf = -g[rows].sum() / (h[rows].sum() + 1.0) * self.rate
        if not depth or len(rows) < 2 * self.least:
            return float(leaf)
        best, total_g, total_h = (1e-3, None, None), g[rows].sum(), h[rows].sum()
        for k in range(x.shape[1]):
            order = rows[np.argsort(x[rows, k], kind="stable")]
            v = x[order, k]
            gl, hl = np.cumsum(g[order])[:-1], np.cumsum(h[order])[:-1]
            gain = gl**2 / (hl + 1) + (total_g - gl) ** 2 / (total_h - hl + 1) - total_g**2 / (total_h + 1)
            size = np.arange(1, len(order))
            gain[(v[1:] <= v[:-1]) | (size < self.least) | (size > len(order) - self.least)] = -np.inf
            if len(gain) and gain.max() > best[0] + 1e-9:
                i = int(gain.argmax())
                best = (float(gain[i]), k, float((v[i] + v[i + 1]) / 2))
        _, k, cut = best
        if k is None:
            return float(leaf)
        low = x[rows, k] <= cut
        return (k, cut, self._grow(x, g, h, rows[low], depth - 1), self._grow(x, g, h, rows[~low], depth - 1))

    def _value(self, tree, x: np.ndarray) -> np.ndarray:
        if not isinstance(tree, tuple):
            return np.full(len(x), tree)
        k, cut, low, high = tree
        return np.where(x[:, k] <= cut, self._value(low, x), self._value(high, x))

    def fit(self, x: np.ndarray, y: np.ndarray) -> BoostedTrees:
        mean = np.clip(y.mean(), 1e-3, 1 - 1e-3)
        self.start = float(np.log(mean / (1 - mean)))
        score = np.full(len(y), self.start)
        for _ in range(self.trees):
            p = 1 / (1 + np.exp(-score))
            tree = self._grow(x, p - y, p * (1 - p), np.arange(len(y)), self.depth)
            self.grown.append(tree)
            score += self._value(tree, x)
        return self

    def score(self, x: np.ndarray) -> np.ndarray:
        return self.start + sum((self._value(t, x) for t in self.grown), np.zeros(len(x)))

    def expression(self, f: Column) -> Column:
        """The score as a column expression over an array of features."""

        def case(tree) -> Column:
            if not isinstance(tree, tuple):
                return F.lit(tree)
            k, cut, low, high = tree
            return F.when(f[k] <= cut, case(low)).otherwise(case(high))

        return reduce(lambda a, b: a + b, map(case, self.grown), F.lit(self.start))


def calibrate(score: np.ndarray, y: np.ndarray, rounds: int = 100) -> tuple[float, float]:
    """Platt scaling: slope and offset that make logistic(slope * score + offset) a probability."""
    slope, offset = 1.0, 0.0
    target = np.where(y > 0, (y.sum() + 1) / (y.sum() + 2), 1 / ((1 - y).sum() + 2))
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(slope * score + offset, -40, 40)))
        g, w = p - target, p * (1 - p) + 1e-9
        a = np.array([[(w * score**2).sum() + 1e-6, (w * score).sum()], [(w * score).sum(), w.sum() + 1e-6]])
        move = np.linalg.solve(a, [(g * score).sum(), g.sum()])
        slope, offset = slope - move[0], offset - move[1]
        if np.abs(move).max() < 1e-9:
            break
    return float(slope), float(offset)


def thresholds(p: np.ndarray, y: np.ndarray, kind: np.ndarray, precision: float = 0.98, floor: float = 0.6) -> list[float]:
    """Per kind the lowest probability from which at least `precision` of the held-out candidates are right."""
    out = []
    for k in range(len(KINDS)):
        mine = kind == k
        order = np.argsort(-p[mine])
        right = np.cumsum(y[mine][order]) / np.arange(1, mine.sum() + 1)
        good = np.flatnonzero(right >= precision)
        out.append(max(float(p[mine][order][good[-1]]), floor) if len(good) else 1.1)
    return out


# -- examples ----------------------------------------------------------------------------------------------


def examples(n: int = 1500, seed: int = 11) -> list[tuple[str, int]]:
    """Made-up sentences with one candidate each, and whether it is personal data."""
    r = random.Random(seed)
    d = lambda k: "".join(r.choice("0123456789") for _ in range(k))
    word = lambda: "".join(r.choice(("an", "er", "on", "the", "re", "es", "ti", "le", "ou", "ch", "st")) for _ in range(r.randint(1, 4)))
    words = lambda k: " ".join(word() for _ in range(k))

    def luhn(k: int, right: bool) -> str:
        body = r.choice(("4", "51", "53", "37", "6011")) + d(k)
        body = body[: k - 1]
        total = sum(sum(divmod(2 * int(c), 10)) if i % 2 == 0 else int(c) for i, c in enumerate(reversed(body)))
        last = (10 - total % 10) % 10
        return body + str(last if right else (last + r.randint(1, 9)) % 10)

    def grouped(x: str, by: str) -> str:
        return by.join(x[i : i + 4] for i in range(0, len(x), 4))

    def phone() -> str:
        return r.choice((f"({d(3)}) {d(3)}-{d(4)}", f"{d(3)}-{d(3)}-{d(4)}", f"{d(3)}.{d(3)}.{d(4)}", f"0{d(2)} {d(4)} {d(4)}", f"00{d(2)} {d(2)} {d(7)}", f"0{d(3)}/{d(6)}", f"0{d(1)} {d(2)} {d(2)} {d(2)} {d(2)}"))

    def number() -> str:
        return r.choice((f"{d(2)} {d(2)} {d(2)}", f"{r.randint(1, 31)}.{r.randint(1, 12)}.{r.randint(1900, 2030)}", f"{r.randint(1900, 2030)}-{r.randint(10, 12)}-{r.randint(10, 28)}", f"{d(3)}-{d(3)}", f"978-3-{d(2)}-{d(6)}", f"{r.randint(1900, 2030)}/{r.randint(10, 99)}", f"{d(2)}/{d(2)}", f"{d(3)} {d(3)} {d(3)}", f"{d(4)} {d(4)}", f"{d(3)}-{d(2)}-{d(4)}", f"{d(5)}-{d(5)}"))

    tel = ("Tel. ", "phone: ", "call me on ", "call ", "Telefon ", "mobile ", "fax: ", "tel ")
    no = ("order ", "invoice no. ", "ISBN ", "version ", "page ", "ref ", "id ", "from ", "years ", "score ", "")
    mail = ("mail ", "contact ", "write to ", "e-mail: ", "")
    pay = ("card ", "visa: ", "credit card number ", "payment with card ")
    ip6 = lambda: ":".join(f"{r.randrange(0x10000):x}" for _ in range(8))
    clock = lambda: ":".join(d(2) for _ in range(r.randint(4, 5)))
    user = lambda: word() + r.choice((".", "", "_")) + word()
    host = lambda: "mail" + d(1) if r.random() < 0.3 else word() + word()
    top = lambda: r.choice(("com", "org", "net", "de", "fr"))
    makers = (
        (lambda: r.choice(tel) + phone(), 1),
        (lambda: words(1) + " " + f"({d(3)}) {d(3)}-{d(4)}", 1),
        (lambda: r.choice(no) + number(), 0),
        (lambda: r.choice(no) + number(), 0),
        (lambda: r.choice(no) + phone().replace("(", "").replace(")", ""), 0),
        (lambda: r.choice(mail) + user() + r.choice((" (at) ", "(at)", " [at] ", "[at]")) + host() + r.choice((" (dot) ", "[dot]", ".")) + top(), 1),
        (lambda: r.choice(mail) + user() + " at " + host() + " dot " + top(), 1),
        (lambda: user() + " at " + host() + ". " + word(), 0),
        (lambda: words(2) + " at " + word() + ". " + word().capitalize(), 0),
        (lambda: user() + "@" + host() + " ." + word(), 0),
        (lambda: r.choice(pay) + grouped(luhn(16, r.random() < 0.5), r.choice((".", " ", "-"))), 1),
        (lambda: r.choice((*no, words(1) + " ")) + grouped(luhn(16, False), r.choice(("", "", " ", "-"))), 0),
        (lambda: words(1) + " " + luhn(16, False), 0),
        (lambda: words(1) + " " + d(16), 0),
        (lambda: words(1) + " " + grouped(luhn(16, True), "."), 1),
        (lambda: r.choice(("ip ", "host ", "server ", "", "address ")) + ip6(), 1),
        (lambda: r.choice(("at ", "time ", "", "score ", "ratio ")) + clock(), 0),
    )
    out = []
    for i in range(n):
        make, label = makers[i % len(makers)]
        out.append((f"{words(r.randint(0, 5))} {make()}{r.choice(('', '.', ','))} {words(r.randint(0, 4))}", label))
    return out


class Detector:
    """Fitted trees with their calibration and thresholds."""

    def __init__(self, trees: BoostedTrees, slope: float, offset: float, cut: list[float]):
        self.trees, self.slope, self.offset, self.cut = trees, slope, offset, cut

    def probability(self, f: Column) -> Column:
        return 1 / (1 + F.exp(-(self.trees.expression(f) * self.slope + self.offset)))


def training_set(spark: SparkSession, n: int = 1500) -> tuple[np.ndarray, np.ndarray]:
    """Features and labels of the candidates in the examples, by the expressions used on the corpus."""
    literal = F.lit(json.dumps([{"text": t, "label": y} for t, y in examples(n)]))
    made = spark.range(1).select(F.explode(F.from_json(literal, "array<struct<text:string,label:int>>")).alias("e"))
    got = _with_features(candidates(made.select(F.col("e.label").alias("label"), F.col("e.text").alias("_text"))))
    # taken out of the arrays here: exploding them would push a filter, and with it every step written out again, below the search
    rows = [(r["label"], f) for r in got.select("label", F.transform("loose", lambda c: c["f"]).alias("fs")).collect() for f in r["fs"]]
    return np.array([f for _, f in rows], dtype=float), np.array([y for y, _ in rows], dtype=float)


_FITTED: list[Detector] = []


def detector(spark: SparkSession) -> Detector:
    """Fit on four fifths of the examples' candidates, calibrate and choose thresholds on the rest."""
    if not _FITTED:
        x, y = training_set(spark)
        held = np.arange(len(y)) % 5 == 0
        trees = BoostedTrees().fit(x[~held], y[~held])
        score = trees.score(x[held])
        slope, offset = calibrate(score, y[held])
        p = 1 / (1 + np.exp(-(slope * score + offset)))
        _FITTED.append(Detector(trees, slope, offset, thresholds(p, y[held], x[held, 0])))
    return _FITTED[0]


# -- the operator --------------------------------------------------------------------------------------


def find(docs: DataFrame, found: Detector) -> DataFrame:
    """docs (with _text) and `base`, `spans`: sorted arrays of (start, kind, end, found)."""
    featured = _with_features(candidates(docs))
    cut = F.array(*map(F.lit, found.cut))

    def rated(x: Column) -> Column:
        return F.struct(found.probability(x["f"]).alias("p"), x["span"].alias("span"))

    scored = featured.withColumn("loose", F.transform("loose", rated))
    passed = scored.withColumn("loose", F.filter("loose", lambda x: x["p"] >= F.element_at(cut, x["span"]["kind"] + 1)))

    sorted_ = F.sort_array(F.transform("loose", lambda x: F.struct(x["span"]["start"].alias("start"), x["span"]["kind"].alias("kind"), x["p"].alias("p"), x["span"].alias("span"))))
    ordered = passed.withColumn("loose", sorted_)
    added = F.when(F.size("loose") > 1, _unbeaten("loose")).otherwise(F.transform("loose", lambda x: x["span"]))
    return ordered.select(*docs.columns, "base", F.sort_array(F.concat("base", added)).alias("spans"))


def _unbeaten(rated: str) -> Column:
    """Of sorted spans (start, kind, p, span) those that overlap no better one: more probable, or else earlier.

    Spans of one kind do not overlap.  So of all that start before a span, only the last of each other kind can reach
    into it, and looking back at these from every span finds every pair that overlaps.
    """
    spans = F.col(rated)

    def mark(k: int):
        return lambda x, i: F.when(x["kind"] == k, i).otherwise(F.lit(-1))

    def look(x: Column, i: Column) -> Column:
        lost = []
        for k in range(len(KINDS)):
            at = x[f"last{k}"]
            y = F.get(spans, at)
            meets = (at >= 0) & (y["span"]["end"] > x["x"]["start"])
            lost.append(F.when(meets, F.when(x["x"]["p"] > y["p"], at).otherwise(i)).otherwise(F.lit(-1)))
        return F.array(*lost)

    last = [_before(_running(F.transform(spans, mark(k)), F.greatest), -1).alias(f"last{k}") for k in range(len(KINDS))]
    lost = F.flatten(F.transform(F.arrays_zip(spans.alias("x"), *last), look))
    stay = F.array_except(F.sequence(F.lit(0), F.size(spans) - 1), lost)
    return F.transform(stay, lambda i: F.get(spans, i)["span"])


def shown(spans: str) -> Column:
    """kind:start:end of each span, comma-joined."""
    names = F.array(*map(F.lit, KINDS))
    one = F.transform(spans, lambda x: F.concat_ws(":", F.element_at(names, x["kind"] + 1), x["start"], x["end"]))
    return F.array_join(one, ",")


def redact(text: str, spans: str, chunks: str) -> Column:
    """The text with each stretch of overlapping spans replaced by the kind of its first."""
    tags = F.array(*[F.lit(f"[{k.upper()}]") for k in KINDS])
    reach = _running(F.transform(spans, lambda x: x["end"]), F.greatest)

    def put(x: Column, done: Column) -> Column:
        tagged = F.concat(_piece(text, chunks, done, x["start"] - done), F.element_at(tags, x["kind"] + 1))
        return F.when(x["start"] < done, F.lit("")).otherwise(tagged)

    rest = F.substring(F.col(text), F.element_at(reach, -1) + 1, F.length(text))
    return F.when(F.size(spans) > 0, F.concat(F.array_join(F.zip_with(spans, _before(reach, 0), put), ""), rest)).otherwise(F.col(text))


def op1_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts of the base kinds, their digest, and all spans, for all of documents."""
    docs = runtime.id_text(runtime.documents(spark, sf_dir)).select("doc_id", F.coalesce("text", F.lit("")).alias("_text"))
    got = find(docs, detector(spark))
    counts = [F.size(F.filter("base", _of_kind(k))).cast("long").alias(f"n_{name}") for k, name in enumerate(KINDS)]
    return got.select("doc_id", *counts, F.sha2(shown("base"), 256).alias("base_sha256"), shown("spans").alias("spans"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: every document, its spans of personal data replaced by tags (n_chars follows)."""
    row = F.struct(*[F.col(f"`{c}`") for c in docs.columns])
    got = find(docs.select(row.alias("_row"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("_text")), detector(spark))
    got = got.withColumn("_chunks", F.when(F.size("spans") > 0, _chunks("_text")).otherwise(F.array().cast("array<string>")))
    text = F.when(F.size("spans") > 0, redact("_text", "spans", "_chunks")).otherwise(F.col("_row.text"))
    new = got.select("_row", text.alias("_new"))
    out = []
    for c in docs.columns:
        if c == "text":
            out.append(F.col("_new").alias(c))
        elif c == "n_chars":
            out.append(F.length("_new").cast(docs.schema[c].dataType).alias(c))
        else:
            out.append(F.col(f"_row.`{c}`").alias(c))
    return new.select(*out)
