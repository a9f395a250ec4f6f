"""Personal data by candidate gradient boosting, in DataFrame operations only.

Generators with high recall propose spans, which may overlap: windows of card length start at every group of a longer run of
digits. Each candidate gets format and context features of small ranges, among them whether its check digits are right. Trees
are boosted on candidates of planted texts (:mod:`recurra.llm.planted`): values with their usual and unusual surroundings,
some with a wrong digit, and look-alikes, some with check digits that are right by chance. So neither form nor context decides
alone: a wrong check sum behind a card's words is selected, a right one in an order number is not. A threshold for each kind
is calibrated on the planted texts that were held out of the fit, at a stated precision. The model becomes a column
expression. Spans of the base rules always stay; the method adds the candidates of other kinds that reach their threshold.

The texts are read once, without a shuffle. Patterns use possessive repeats and anchored starts, so matching takes time in
proportion to the text. Null texts count as empty; every row gives one row, repeated rows alike; no rows give no rows.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from recurra.llm import planted
from recurra.llm.boosting import Boosted, Node, fit, threshold
from recurra.llm.common import fresh_name, text_or_empty
from recurra.runtime.storage import cut

PRECISION = 0.95
SAMPLES = 1200  # planted texts a kind
BASE = ("email", "ip", "card", "phone")
#: The base patterns, written so that they match the same spans in linear time.
BASE_PATTERNS = {
    "email": r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[ -]?[0-9])++",
    "phone": r"\+[0-9][ ().0-9-]+[0-9]",
}


def window(*digits: int) -> str:
    """A zero-width match at the start of a digit group, capturing a window with so many digits that ends with a group, and what follows."""
    forms = "|".join(f"[0-9](?:[ -]?[0-9]){{{n - 1}}}" for n in digits)
    return rf"(?<![0-9])(?=[0-9]{{2}})(?=((?:{forms})(?![0-9]))([^\n]{{0,4}}))"


#: Generators of further kinds, and what a text must hold for one.
MORE_PATTERNS = {
    "secret": r"(?<![A-Za-z0-9_+/=-])[A-Za-z0-9_+/=-]{20,}+",
    "national_phone": r"(?<!\+[0-9]{1,3} ?)\([0-9]{3}\) ?[0-9]{3}-[0-9]{4}(?![0-9])",
    "social": r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])",
    "iban": r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){3,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])",
    "written_email": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]{1,64}+ ?(?:\(at\)|\[at\]) ?[A-Za-z0-9-]{1,64}+(?: ?(?:\(dot\)|\[dot\]|\.) ?[A-Za-z0-9-]{2,32}+){1,4}+",
    "number": window(16),
    "other_number": window(15, 14, 19, 13),
}
HINTS = {
    "email": "@", "ip": r"[0-9]\.[0-9]", "card": r"[0-9](?:[ -]?[0-9]){13}", "phone": r"\+[0-9]", "secret": "[A-Za-z0-9_+/=-]{20}", "national_phone": r"\([0-9]{3}\)",
    "social": "[0-9]-[0-9]{2}-[0-9]", "iban": "[A-Z]{2}[0-9]{2}", "written_email": r"\(at\)|\[at\]", "number": "[0-9](?:[ -]?[0-9]){12}", "other_number": "[0-9](?:[ -]?[0-9]){12}",
}
KINDS = (*BASE, *MORE_PATTERNS)
#: Words before a candidate, by group; the last group that occurs counts.
CONTEXT = (
    r"mail|kontakt|contact|correo|courriel", r"\bip\b|host|addr", r"card|visa|karte|tarjeta|carte|credit|amex|mastercard", r"phone|tel|fon\b|call|fax|llama|appel|anruf", r"ssn|social",
    r"iban|account|konto|cuenta|compte|bank", r"token|secret|key|passw|pwd|auth|bearer|credential", r"order|invoice|isbn|track|serial|ean\b|upc|version|build|bestell|factur|rechnung|pedido|commande|part|article|ticket|section|\bno\.|stamp",
    r"commit|sha-?[0-9]*|md5|hash|checksum|digest|uuid|base64|etag|revision",
)
FEATURES = ("kind", "digits", "breaks", "letters", "length", "check", "prefix", "part", "context", "before", "after")
BEFORE = 32  # characters of context
#: Only texts with one of these can hold a candidate.
HINT = r"[0-9@]|\(at\)|\[at\]|[A-Za-z0-9_+/=-]{20}"


def spans(text: Column, pattern: str) -> Column:
    """Matches of a pattern with start (code points), text, and the neighbouring characters.

    A pattern from :func:`window` matches nothing itself and captures. Starts are running sums of the gaps and matches before,
    by blocks, so many matches in a text stay cheap.
    """
    overlapping = pattern.startswith(window(1)[:20])
    if overlapping:
        text = F.concat(F.lit(" "), text)  # a match of no width at the start would leave no gap
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(1 if overlapping else 0))
    heads = F.regexp_extract_all(text, F.lit(pattern), F.lit(2)) if overlapping else F.transform(found, lambda m: F.lit(""))
    steps = F.transform(
        F.arrays_zip(F.split(text, pattern, -1).alias("gap"), found.alias("text"), heads.alias("head")),
        lambda x: F.struct(
            F.length(x["gap"]).alias("gap"), F.lit(0).alias("own") if overlapping else F.coalesce(F.length(x["text"]), F.lit(0)).alias("own"), F.coalesce(F.length(x["text"]), F.lit(0)).alias("length"),
            x["text"].alias("text"), F.right(x["gap"], F.lit(BEFORE)).alias("before"), (x["head"] if overlapping else F.left(x["gap"], F.lit(4))).alias("head"),
        ),
    )
    # Each stage is an array of one struct, so that its parts are computed once and not again for every match.
    size = lambda part: F.aggregate(part, F.lit(0), lambda a, x: a + x["gap"] + x["own"])
    n = F.size(found)
    block = F.greatest(F.ceil(F.sqrt(n)).cast("int"), F.lit(64))
    state = F.transform(F.array(F.struct(steps.alias("steps"), n.alias("n"), block.alias("block"))), lambda x: x.withField("sums", F.transform(F.sequence(F.lit(0), F.floor(x["n"] / x["block"]).cast("int")), lambda b: size(F.slice(x["steps"], b * x["block"] + 1, x["block"])))))
    add = lambda a, y: F.struct((a["at"] + y).alias("at"), F.array_append(a["all"], a["at"]).alias("all"))
    first = F.struct(F.lit(-1 if overlapping else 0).alias("at"), F.array().cast("array<int>").alias("all"))
    state = F.transform(state, lambda x: x.withField("starts", F.aggregate(x["sums"], first, add, lambda a: a["all"])))
    return F.transform(state, lambda x: _placed(x, overlapping, size))[0]


def _placed(x: Column, overlapping: bool, size) -> Column:
    """The matches of a state: ``starts`` of its blocks, and steps within them."""
    steps, n, block = x["steps"], x["n"], x["block"]
    whole = lambda i: F.floor(i / block).cast("int")
    before = (lambda i: F.right(F.array_join(F.transform(F.slice(steps, F.greatest(i - 9, F.lit(1)), F.least(i + 1, F.lit(11))), lambda s: s["before"]), ""), F.lit(BEFORE))) if overlapping else (lambda i: F.element_at(steps, i + 1)["before"])
    one = lambda i: F.struct(
        (F.element_at(x["starts"], whole(i) + 1) + size(F.slice(steps, whole(i) * block + 1, i % block)) + F.element_at(steps, i + 1)["gap"]).alias("start"),
        F.element_at(steps, i + 1)["length"].alias("length"),
        F.element_at(steps, i + 1)["text"].alias("text"),
        before(i).alias("before"),
        (F.element_at(steps, i + 1 if overlapping else i + 2)["head"]).alias("after"),
    )
    return F.when(n > 0, F.transform(F.sequence(F.lit(0), n - 1), one)).otherwise(F.array().cast("array<struct<start:int,length:int,text:string,before:string,after:string>>"))


def digits_of(match: Column) -> Column:
    return F.regexp_replace(match, "[^0-9]", "")


def luhn(digits: Column) -> Column:
    """Whether the Luhn sum of a digit string is a multiple of ten."""
    n = F.length(digits)
    digit = lambda i: F.substring(digits, i, F.lit(1)).cast("int")
    doubled = lambda i: (n - i) % 2 == 1
    total = F.aggregate(F.sequence(F.lit(1), n), F.lit(0), lambda a, i: a + F.when(doubled(i), digit(i) * 2 - F.when(digit(i) > 4, 9).otherwise(0)).otherwise(digit(i)))
    return (n > 0) & (total % 10 == 0)


def mod97(code: Column) -> Column:
    """Whether an international account number, first four characters moved to the end and letters as two digits, leaves one."""
    plain = F.regexp_replace(code, " ", "")
    turned = F.concat(F.substring(plain, 5, 64), F.substring(plain, 1, 4))
    add = lambda a, c: F.when(c.between("0", "9"), a * 10 + c.cast("int")).when(c != "", a * 100 + F.ascii(c) - 55).otherwise(a) % 97
    return F.aggregate(F.split(turned, ""), F.lit(0), add) == 1


def sure(kind: str, match: Column) -> Column:
    """For the base kinds the base rule; for others whether the form holds what it should: check digits, ranges, a mix of characters."""
    digits = digits_of(match)
    n = F.length(digits)
    if kind == "ip":
        plain = lambda p: F.regexp_replace(p, "^0+", "")
        return F.forall(F.split(match, r"\."), lambda p: F.when(F.length(plain(p)) > 3, False).when(plain(p) == "", True).otherwise(plain(p).cast("int") <= 255))
    if kind == "card":
        return n.between(14, 19) & F.when(n.between(14, 19), luhn(digits)).otherwise(False)
    if kind == "phone":
        return n.between(10, 15)
    if kind == "secret":
        return match.rlike("[0-9]") & match.rlike("[A-Za-z]") & (n * 6 >= F.length(match)) & ~match.rlike("[a-z]{5}|[/_-].*[/_-].*[/_-]")
    if kind == "social":
        return ~match.rlike("^(000|666|9)|-00-|-0000$")
    if kind in ("number", "other_number"):
        return luhn(digits)
    if kind == "iban":
        return mod97(match)
    if kind == "written_email":
        return match.rlike(r"[(\[]dot[)\]]|[a-z0-9]\.[a-z]{2,6}$")
    return F.lit(True)


def features(kind: int, match: Column, before: Column, after: Column, form: Column) -> Column:
    """Small integers of a candidate (FEATURES gives the order)."""
    digits = F.length(digits_of(match))
    letters = F.when(~match.rlike("[A-Za-z]"), 0).when(match.rlike("^[0-9a-f]+$"), 1).when(~match.rlike("[a-z]"), 2).when(match.rlike("^[A-Za-z]+$"), 3).otherwise(4)
    length = F.length(match)
    size = F.when(length < 16, 0).when(length < 24, 1).when(length < 32, 2).when(length == 32, 3).when(length < 40, 4).when(length == 40, 5).when(length < 64, 6).when(length == 64, 7).otherwise(8)
    prefix = F.when(match.rlike("^(4|5[1-5]|2[2-7]|3[4-7]|6011|65)"), 1).when(match.rlike("^(97[89]|1[5-9]|20[0-9]{2})"), 2).otherwise(0)
    part = before.rlike("[0-9][ -]?$").cast("int") + after.rlike("^[ -]?[0-9]").cast("int") * 2
    context = F.lit(0)
    for k, words in enumerate(CONTEXT):
        context = F.when(F.lower(before).rlike(words), k + 1).otherwise(context)
    side = lambda c: F.when(c == "", 0).when(c.rlike(r"^\s"), 1).when(c.rlike("^[\"'(<\\[=:]"), 2).when(c.rlike("^[0-9A-Za-z]"), 3).otherwise(4)
    values = (F.lit(kind), F.least(digits, F.lit(40)), F.least(F.length(F.regexp_replace(match, "[^ ./_-]", "")), F.lit(4)), letters, size, form.cast("int"), prefix, part, context, side(F.right(before, F.lit(1))), side(after))
    return F.struct(*(v.cast("int").alias(n) for n, v in zip(FEATURES, values, strict=True)))


ARRAY = "array<struct<kind:int,start:int,end:int,sure:boolean,features:struct<%s>>>" % ",".join(f"{f}:int" for f in FEATURES)


def proposed(text: Column, k: int, kind: str, pattern: str) -> Column:
    """One generator's candidates in a text, as kind, start, end, sure and features."""

    def one(c: Column) -> Column:
        form = F.coalesce(sure(kind, c["text"]), F.lit(False))
        shown = features(k, c["text"], c["before"], F.coalesce(c["after"], F.lit("")), form)
        return F.struct(F.lit(k).alias("kind"), c["start"].alias("start"), (c["start"] + c["length"]).alias("end"), form.alias("sure"), shown.alias("features"))

    return F.when(text.rlike(HINT) & text.rlike(HINTS[kind]), F.transform(spans(text, pattern), one)).otherwise(F.array().cast(ARRAY))


def candidates(docs: DataFrame, text_col: str = "text", found: str = "found") -> DataFrame:
    """``docs`` with the candidates of all generators in an array column; nothing but the hint is matched in plain texts."""
    text = text_or_empty(text_col)
    patterns = (BASE_PATTERNS | MORE_PATTERNS).values()
    return docs.withColumn(found, F.concat(*(proposed(text, k, kind, p) for k, (kind, p) in enumerate(zip(KINDS, patterns, strict=True)))))


def labelled(spark: SparkSession, samples: int, seed: int) -> np.ndarray:
    """Candidates of planted texts: feature values, the half they belong to, and whether they are one of the planted values."""
    texts = planted.texts(samples, seed)
    rows = candidates(spark.createDataFrame([(i, t) for i, (t, _) in enumerate(texts)], "id long, text string")).select("id", F.explode("found").alias("c"))
    rows = rows.where(F.col("c.kind") >= len(BASE)).select("id", "c.kind", "c.start", "c.end", "c.features").collect()
    data = [[*r.features, r.id % 2, planted.matches(texts[r.id][1], KINDS[r.kind], r.start, r.end)] for r in rows]
    return np.array(sorted(data), dtype=np.int64).reshape(len(data), len(FEATURES) + 2)


@dataclass(frozen=True)
class Selector:
    """Trees and the least score of each kind."""

    model: Boosted
    least: dict[int, float]


def learn(spark: SparkSession, precision: float = PRECISION, samples: int = SAMPLES, seed: int = 1) -> Selector:
    """Trees fitted on one half of the planted texts, and a threshold per kind from the other half.

    ``samples`` texts a kind bound what reaches the driver, whatever the size of the corpus.
    """
    data = labelled(spark, samples, seed)
    x, half, positive = data[:, : len(FEATURES)], data[:, -2], data[:, -1].astype(float)
    first = half == 0
    model = fit(x[first], positive[first], 1 - positive[first], trees=60, depth=4)
    score = model.margin(x)
    return Selector(model, {k: threshold(score[own], positive[own], 1 - positive[own], precision) for k in range(len(BASE), len(KINDS)) for own in [(x[:, 0] == k) & ~first]})


def accuracy(spark: SparkSession, selector: Selector, samples: int = SAMPLES // 4, seed: int = 2) -> dict[str, tuple[float, float]]:
    """Precision and recall by kind on planted texts of another seed."""
    data = labelled(spark, samples, seed)
    x, positive = data[:, : len(FEATURES)], data[:, -1].astype(bool)
    score, out = selector.model.margin(x), {}
    for k, least in selector.least.items():
        own = x[:, 0] == k
        taken = score[own] >= least
        out[KINDS[k]] = (float((taken & positive[own]).sum() / max(1, taken.sum())), float((taken & positive[own]).sum() / max(1, positive[own].sum())))
    return out


def margin(model: Boosted, x: Column) -> Column:
    """The trees as a column expression over a features struct."""

    def tree(node: Node) -> Column:
        if node.feature < 0:
            return F.lit(node.value)
        return F.when(x[FEATURES[node.feature]] <= node.at, tree(node.low)).otherwise(tree(node.high))

    total = F.lit(model.start)
    for t in model.trees:
        total = total + tree(t)
    return total


def detect(docs: DataFrame, precision: float = PRECISION, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, spans): array of start, rank (order of KINDS), end, kind, sorted; base spans and selected candidates."""
    selector = learn(docs.sparkSession, precision)
    # Stored, so that the generators and the trees are two plans: as one they are too large to be compiled.
    found = cut(candidates(docs.select(F.col(id_col), F.col(text_col).alias("_text")), "_text", "_found").select(id_col, "_found"))
    return found.select(id_col, selected(F.col("_found"), selector).alias("spans"))


def selected(found: Column, selector: Selector) -> Column:
    """Base spans that pass their rule, and other candidates at or above the threshold of their kind that no base span is already."""
    limit = F.array(*(F.lit(float(selector.least.get(k, 0.0))) for k in range(len(KINDS))))
    is_card = lambda c: c["sure"] & c["kind"].isin(KINDS.index("number"), KINDS.index("other_number")) & (c["features"]["part"] == 0) & (c["features"]["digits"] >= 14)
    chosen = F.filter(found, lambda c: F.when(c["kind"] < len(BASE), c["sure"]).otherwise(~is_card(c) & (margin(selector.model, c["features"]) >= F.element_at(limit, c["kind"] + 1))))
    names = F.array(*map(F.lit, KINDS))
    return F.array_sort(F.transform(chosen, lambda c: F.struct(c["start"].alias("start"), c["kind"].alias("rank"), c["end"].alias("end"), F.element_at(names, c["kind"] + 1).alias("kind"))))


def joined(found: Column) -> Column:
    return F.array_join(F.transform(found, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def redact(docs: DataFrame, precision: float = PRECISION, text_col: str = "text") -> DataFrame:
    """``docs`` with the detected spans of the text replaced by their kind in brackets; overlapping spans become one.

    Null texts stay null.
    """
    selector = learn(docs.sparkSession, precision)
    inner = fresh_name(docs.columns, "found")
    rows = candidates(docs, text_col, inner)
    text = F.col(text_col)
    start = F.struct(F.lit("").alias("out"), F.lit(0).alias("at"))
    step = lambda a, s: F.struct(
        F.concat(a["out"], F.when(s["start"] >= a["at"], F.concat(F.substring(text, a["at"] + 1, s["start"] - a["at"]), F.lit("["), F.upper(s["kind"]), F.lit("]"))).otherwise("")).alias("out"),
        F.greatest(a["at"], s["end"]).alias("at"),
    )
    clean = F.aggregate(selected(F.col(inner), selector), start, step, lambda a: F.concat(a["out"], F.substring(text, a["at"] + 1, F.length(text))))
    return rows.withColumn(text_col, F.when(F.exists(inner, lambda c: F.lit(True)), clean).otherwise(text)).drop(inner)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = detect(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
    base = F.filter("spans", lambda s: s["rank"] < len(BASE))
    count = lambda k: F.size(F.filter("spans", lambda s: s["rank"] == k)).cast("long")
    return rows.select("doc_id", *(count(k).alias(f"n_{kind}") for k, kind in enumerate(BASE)), F.sha2(joined(base), 256).alias("base_sha256"), joined(F.col("spans")).alias("spans"))
