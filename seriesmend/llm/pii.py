"""Personal data: base patterns plus gradient-boosted candidates, all in Spark SQL.

Base spans are the leftmost non-overlapping matches of four fixed kinds; matches that fail
their check are dropped.  Offsets come from the gaps between matches: regexp_extract_all
gives the matches, split with the same pattern the gaps, and running sums the positions (in
code points, end exclusive).  Patterns are written with possessive repeats and look-behind
starts, which match the same spans in linear time on very long runs.

Candidates.  Wide generators propose spans that look like addresses, numbers, groups of digits
or keys and may overlap.  Boosted trees (Spark ML) score them on format and context features.
Their labels do not ask the base patterns: a candidate counts as personal when format and
check-sum evidence agree (a host with an alphabetic top level; a Luhn-valid number of card
length; a country code and 10 to 15 digits; four octets; a long mixed key after an
assignment), as harmless when it is contradicted (no dot after the at sign, a failed check sum,
an octet over 255, too few digits, a run of letters), and as unknown otherwise.  Unknown
candidates are scored but teach nothing.  One pass writes the candidates of all documents as a
narrow table.  Texts fall into two halves by hash; each half has its own trees, fitted on at
most `sample` labelled candidates per generator of the other half (chosen by hash), so no
candidate is scored by trees that saw its text.  Only the fit is bounded: the threshold of each
generator is the lowest score bin from which the wanted precision holds, counted over the
labelled candidates of all documents.  Trees become CASE expressions, so scoring stays in the
scan, without Python, joins or shuffles.  Accepted candidates that overlap no base span are
added to the base spans; keys and tokens are a kind of their own, `secret`.

Defined cases.  Null texts count as empty.  Repeated rows give repeated results.  Empty tables
or candidates of one label only give base spans only; a generator that reaches the precision
in no bin adds none.  Extra columns are ignored by `find_pii` and kept by `redact`.
"""

from __future__ import annotations

from functools import reduce
from math import log

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import stash

# The base patterns, in linear-time form.
EMAIL = r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
IP = r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++"
CARD = r"[0-9](?:[\x20-]?[0-9])++"
PHONE = r"\+[0-9][\x20().0-9-]+[0-9]"
KINDS = ("email", "ip", "card", "phone")
#: What spans may also be, besides the base kinds.
ADDED_KINDS = (*KINDS, "secret")
# The generators and what must be in a text for each to matter.
ADDRESS_LIKE = r"(?<![^\x20\x09-\x0D|])[^\x20\x09-\x0D@|]++@[^\x20\x09-\x0D@|]{3,}+"
NUMBER_LIKE = r"(?<![0-9])[+(]?[0-9][0-9\x20().-]{5,}[0-9]"
GROUPED = r"(?<![0-9])[0-9]{3,4}(?:[-.\x20][0-9]{3,4}){2,3}+(?![0-9])"
KEY_LIKE = r"(?<![A-Za-z0-9+/_-])(?=[A-Za-z+/_-]++[0-9]|[0-9+/_-]++[A-Za-z])[A-Za-z0-9+/_-]{16,}+"
NUMERIC = r"text RLIKE r'[0-9][0-9\x20().-]{5}'"
KEYED = r"(text RLIKE r'[A-Za-z+/_-][0-9]|[0-9][A-Za-z+/_-]' AND text RLIKE r'[A-Za-z0-9+/_-]{16}')"
GENERATORS = {"address": (ADDRESS_LIKE, "contains(text, '@')"), "number": (NUMBER_LIKE, NUMERIC), "grouped": (GROUPED, NUMERIC), "key": (KEY_LIKE, KEYED)}
CUES = "(?i)(?:mail|contact|write|phone|tel|call|mobile|card|visa|iban|account|host|server|addr)"
FEATURES = ("digits", "chars", "separators", "plus", "at", "dots", "groups", "luhn", "cue", "glued", "digit_after", "generator", "turns", "assigned", "dots_after_at", "capitals")


def _sql(pattern: str) -> str:
    """A pattern as a raw SQL string literal."""
    return "r'" + pattern + "'" if "'" not in pattern else 'r"' + pattern + '"'


def matches_sql(text: str, pattern: str, when: str) -> str:
    """array<struct<s, start, end>> of a pattern's matches; `when` is a cheap test for any."""
    p = _sql(pattern)
    found = f"regexp_extract_all({text}, {p}, 0)"
    gaps = f"transform(split({text}, {p}, -1), g -> length(g))"
    step = "(acc, x) -> named_struct('at', acc.at + x.gap + length(x.s), 'out', array_append(acc.out, named_struct('s', x.s, 'start', acc.at + x.gap, 'end', acc.at + x.gap + length(x.s))))"
    zero = "named_struct('at', 0, 'out', CAST(array() AS array<struct<s: string, start: int, end: int>>))"
    pairs = f"zip_with({found}, slice({gaps}, 1, size({found})), (s, gap) -> named_struct('s', s, 'gap', gap))"
    return f"CASE WHEN {when} THEN aggregate({pairs}, {zero}, {step}, acc -> acc.out) ELSE CAST(array() AS array<struct<s: string, start: int, end: int>>) END"


def _digits(s: str) -> str:
    return f"regexp_replace({s}, r'[^0-9]+', '')"


def luhn_sql(digits: str) -> str:
    """Whether a string of at most 24 digits passes the check sum."""
    n = f"CAST(substr({digits}, length({digits}) - i, 1) AS INT)"
    term = f"CASE WHEN i % 2 = 0 THEN {n} WHEN {n} > 4 THEN 2 * {n} - 9 ELSE 2 * {n} END"
    return f"(aggregate(sequence(0, greatest(0, least(length({digits}), 24) - 1)), 0, (acc, i) -> acc + {term}) % 10 = 0)"


def with_base_spans(docs: DataFrame) -> DataFrame:
    """docs(doc_id, text) plus column base: array<struct<start, k, end>> by start, then kind."""
    d = docs
    d = d.withColumn("m_email", F.expr(matches_sql("text", EMAIL, "contains(text, '@')")))
    d = d.withColumn("m_ip", F.expr(matches_sql("text", IP, r"text RLIKE r'[0-9]\.[0-9]'")))
    d = d.withColumn("m_card", F.expr(matches_sql("text", CARD, "text RLIKE r'[0-9]'")))
    d = d.withColumn("m_phone", F.expr(matches_sql("text", PHONE, "contains(text, '+')")))
    dg = _digits("x.s")
    good = {
        "email": "m_email",
        "ip": r"filter(m_ip, x -> x.s RLIKE r'^0*(?:25[0-5]|2[0-4][0-9]|1?[0-9]{1,2})(?:\.0*(?:25[0-5]|2[0-4][0-9]|1?[0-9]{1,2})){3}$')",
        "card": f"filter(m_card, x -> CASE WHEN length(x.s) < 14 THEN false WHEN length({dg}) BETWEEN 14 AND 19 THEN {luhn_sql(dg)} ELSE false END)",
        "phone": f"filter(m_phone, x -> length({dg}) BETWEEN 10 AND 15)",
    }
    for k, kind in enumerate(KINDS):
        d = d.withColumn(f"b_{kind}", F.expr(f"transform({good[kind]}, x -> named_struct('start', x.start, 'k', {k}, 'end', x.end))"))
    return d.withColumn("base", F.expr("array_sort(concat(b_email, b_ip, b_card, b_phone))")).drop("m_email", "m_ip", "m_card", "m_phone")


# Parts of the evidence.
OCTETS = r"^0*(?:25[0-5]|2[0-4][0-9]|1?[0-9]{1,2})(?:\.0*(?:25[0-5]|2[0-4][0-9]|1?[0-9]{1,2})){3}$"
QUAD = r"^[0-9]+(?:\.[0-9]+){3}$"
HOSTED = r"^[A-Za-z0-9][A-Za-z0-9._%+-]*+@[A-Za-z0-9][A-Za-z0-9.-]*[.][A-Za-z]{2,}[.,;:!?)>\]]*+$"
CARD_FORM = r"^[0-9]+$|^[0-9]{4}(?:[\x20-][0-9]{2,7}){2,4}$"
TURNS = r"[A-Za-z][0-9]|[0-9][A-Za-z]"
ASSIGNED = r"[=:][\x20]?[\x22']?$"


def label_sql(name: str, before: str) -> str:
    """1 when format and check sum agree, 0 when they are contradicted, null when unknown."""
    dg = _digits("x.s")
    if name == "address":
        return f"CASE WHEN x.s RLIKE r'{HOSTED}' THEN 1D WHEN NOT contains(substring_index(x.s, '@', -1), '.') THEN 0D END"
    if name == "key":
        turns = f"regexp_count(x.s, r'{TURNS}')"
        return f'CASE WHEN {turns} >= 6 AND {before} RLIKE r"{ASSIGNED}" THEN 1D WHEN {turns} <= 1 THEN 0D END'
    card = f"length({dg}) BETWEEN 13 AND 19 AND x.s RLIKE r'{CARD_FORM}'"
    return (
        f"CASE WHEN x.s RLIKE r'{QUAD}' THEN CASE WHEN x.s RLIKE r'{OCTETS}' THEN 1D ELSE 0D END "
        f"WHEN {card} THEN CASE WHEN {luhn_sql(dg)} THEN 1D ELSE 0D END "
        f"WHEN startswith(x.s, '+') THEN CASE WHEN length({dg}) BETWEEN 10 AND 15 AND x.s RLIKE r'^[+][1-9]' THEN 1D ELSE 0D END "
        f"WHEN length({dg}) < 9 THEN 0D END"
    )


def with_candidates(based: DataFrame, labelled: bool = False) -> DataFrame:
    """Adds column cand: array<struct<start, k, end, g, f array<double>, label>> (label null unless asked for)."""
    d, names = based, []
    for g, (name, (pattern, test)) in enumerate(GENERATORS.items()):
        found = matches_sql("text", pattern, test)
        before = "substr(text, greatest(1, x.start - 31), least(32, x.start))"
        dg = _digits("x.s")
        kind = {"address": "0", "key": "4"}.get(name, f"CASE WHEN x.s RLIKE r'{QUAD}' THEN 1 WHEN length({dg}) BETWEEN 13 AND 19 THEN 2 ELSE 3 END")
        features = ", ".join(
            f"CAST({e} AS DOUBLE)"
            for e in (
                f"length({dg})", "length(x.s)", f"length(x.s) - length({dg})", "startswith(x.s, '+')", "contains(x.s, '@')",
                "length(x.s) - length(replace(x.s, '.', ''))", "regexp_count(x.s, r'[0-9]+')", f"CASE WHEN length({dg}) BETWEEN 12 AND 24 THEN {luhn_sql(dg)} ELSE false END",
                f"{before} RLIKE r'{CUES}'", "substr(text, x.start, 1) RLIKE r'[A-Za-z0-9]' AND x.start > 0", "substr(text, x.end + 1, 1) RLIKE r'[A-Za-z0-9]'", str(g),
                f"regexp_count(x.s, r'{TURNS}')", f'{before} RLIKE r"{ASSIGNED}"', "CASE WHEN contains(x.s, '@') THEN regexp_count(substring_index(x.s, '@', -1), r'[.]') ELSE 0 END", "regexp_count(x.s, r'[A-Z]')",
            )
        )
        label = label_sql(name, before) if labelled else "CAST(NULL AS DOUBLE)"
        d = d.withColumn(f"c_{name}", F.expr(f"transform({found}, x -> named_struct('start', x.start, 'k', {kind}, 'end', x.end, 'g', {g}, 'f', array({features}), 'label', CAST({label} AS DOUBLE)))"))
        names.append(f"c_{name}")
    return d.withColumn("cand", F.concat(*names)).drop(*names)


#: Score bins of the calibration, and the half of a text.
BINS = 200
FOLD = "pmod(xxhash64(text, 3), 2)"


class Boosted:
    """Fitted ensembles as SQL: score of an array of features, and thresholds.

    trees: for each half of the texts, the (weight, tree) pairs that score it."""

    def __init__(self, trees: list[list[tuple[float, object]]] = (), thresholds: dict[int, float] | None = None):
        self.trees, self.thresholds = list(trees), thresholds or {}

    @staticmethod
    def _case(node, f: str) -> str:
        if not isinstance(node, tuple):
            return repr(float(node)) + "D"
        i, cut, low, high = node
        return f"CASE WHEN {f}[{i}] <= {cut!r}D THEN {Boosted._case(low, f)} ELSE {Boosted._case(high, f)} END"

    def margin(self, f: str, fold: str) -> str:
        sums = [" + ".join(f"{w!r}D * ({self._case(t, f)})" for w, t in half) or "0D" for half in self.trees] or ["0D"]
        return f"CASE WHEN {fold} = 0 THEN {sums[0]} ELSE {sums[-1]} END"

    def bin(self, f: str, fold: str) -> str:
        """The probability's bin, from 0 to BINS."""
        return f"CAST(floor({BINS} / (1 + exp(-2 * ({self.margin(f, fold)})))) AS INT)"


def _tree(node):
    if node.subtreeDepth() == 0:
        return node.prediction()
    split = node.split()
    return (split.featureIndex(), split.threshold(), _tree(node.leftChild()), _tree(node.rightChild()))


def fit(docs: DataFrame, sample: int = 1000, precision: float = 0.97, rounds: int = 8, depth: int = 3) -> Boosted:
    """Trees from at most `sample` candidates per generator and half; thresholds from all."""
    from pyspark.ml.classification import GBTClassifier
    from pyspark.ml.functions import array_to_vector

    slim = docs.select("doc_id", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).where(f"contains(text, '@') OR {NUMERIC} OR {KEYED}")
    cand = with_candidates(slim, labelled=True).withColumn("fold", F.expr(FOLD))
    rows = cand.select("doc_id", "fold", F.posexplode("cand").alias("nth", "c")).where("c.label IS NOT NULL")
    rows = stash(rows.select("doc_id", "fold", "nth", "c.g", "c.f", "c.label"), "pii-candidates")
    draw = [F.xxhash64("doc_id", "nth"), "doc_id", "nth", "f"]
    picked = [rows.where(f"fold = {h} AND g = {g}").orderBy(*draw).limit(sample) for h in (0, 1) for g in range(len(GENERATORS))]
    drawn = stash(reduce(DataFrame.unionByName, picked).repartition(1), "pii-sample")
    seen = {(r["fold"], r["label"]): r["count"] for r in drawn.groupBy("fold", "label").count().collect()}  # at most 4 rows
    if len({label for _, label in seen}) < 2:
        return Boosted()
    boosted = Boosted()
    for half in (0, 1):
        no, yes = (seen.get((1 - half, label), 0) for label in (0.0, 1.0))
        if not no or not yes:  # nothing to tell apart: the share alone, drawn to the middle
            boosted.trees.append([(1.0, 0.5 * log((yes + 0.5) / (no + 0.5)))])
            continue
        train = drawn.where(f"fold = {1 - half}").select("label", array_to_vector("f").alias("features"))
        model = GBTClassifier(maxIter=rounds, maxDepth=depth, maxBins=32, seed=5, cacheNodeIds=False).fit(train)
        boosted.trees.append([(w, _tree(t._call_java("rootNode"))) for w, t in zip(model.treeWeights, model.trees, strict=True)])
    stats = rows.groupBy("g", F.expr(boosted.bin("f", "fold")).alias("bin")).agg(F.count("*").alias("n"), F.sum("label").alias("hits")).collect()  # at most generators x bins rows
    for g in {r["g"] for r in stats}:
        n = hits = 0
        for r in sorted((r for r in stats if r["g"] == g and r["bin"] >= BINS // 2), key=lambda r: -r["bin"]):
            n, hits = n + r["n"], hits + r["hits"]
            if hits >= precision * n:
                boosted.thresholds[g] = r["bin"] / BINS
    return boosted


def outermost(spans: str) -> str:
    """Spans that lie in no other, longer one (the array rides in a lambda, so it is made once)."""
    inner = "filter(a, s -> NOT exists(a, o -> o.start <= s.start AND s.end <= o.end AND o.end - o.start > s.end - s.start))"
    return f"transform(array({spans}), a -> {inner})[0]"


def with_spans(docs: DataFrame, model: Boosted) -> DataFrame:
    """docs(..., text) plus base and spans (base and accepted candidates, by start, then kind)."""
    based = with_base_spans(docs)
    if not model.thresholds:
        return based.withColumn("spans", F.col("base"))
    limit = "CASE c.g " + " ".join(f"WHEN {g} THEN {round(t * BINS)}" for g, t in model.thresholds.items()) + f" ELSE {BINS + 1} END"
    clear = "NOT exists(base, b -> b.start < c.end AND c.start < b.end)"
    d = with_candidates(based).withColumn("fresh", F.expr(f"filter(cand, c -> {clear})")).drop("cand").withColumn("fold", F.expr(f"CASE WHEN size(fresh) > 0 THEN {FOLD} END"))
    d = d.withColumn("added", F.expr(f"transform(filter(fresh, c -> {model.bin('c.f', 'fold')} >= {limit}), c -> named_struct('start', c.start, 'k', c.k, 'end', c.end))")).drop("fresh", "fold")
    return d.withColumn("spans", F.expr(f"array_sort(array_distinct(concat(base, {outermost('added')})))")).drop("added")


def _joined(spans: str) -> Column:
    names = "array(" + ", ".join(f"'{k}'" for k in ADDED_KINDS) + ")"
    return F.expr(f"array_join(transform({spans}, s -> concat({names}[s.k], ':', s.start, ':', s.end)), ',')")


def find_pii(docs: DataFrame, sample: int = 1000) -> DataFrame:
    """doc_id, counts of base spans by kind, base_sha256, spans (kind:start:end, comma-joined),
    n_spans and n_added (the number of spans, and of those that the base patterns lack)."""
    slim = docs.select("doc_id", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    d = with_spans(slim, fit(docs, sample))
    names = "array(" + ", ".join(f"'{k}'" for k in ADDED_KINDS) + ")"
    told = f"transform(array(spans), a -> named_struct('s', array_join(transform(a, s -> concat({names}[s.k], ':', s.start, ':', s.end)), ','), 'n', CAST(size(a) AS BIGINT)))[0]"
    d = d.select("doc_id", *[F.size(f"b_{k}").cast("long").alias(f"n_{k}") for k in KINDS], F.sha2(_joined("base"), 256).alias("base_sha256"), F.expr(told).alias("told"))
    n_base = sum((F.col(f"n_{k}") for k in KINDS), F.lit(0))
    return d.select("doc_id", *[f"n_{k}" for k in KINDS], "base_sha256", F.col("told.s").alias("spans"), F.col("told.n").alias("n_spans"), (F.col("told.n") - n_base).alias("n_added"))


def redact(docs: DataFrame, sample: int = 1000) -> DataFrame:
    """docs with every span of text replaced by its kind in brackets; null texts stay null.

    Overlapping spans are redacted as one, under the first one's kind."""
    columns = docs.columns
    inner = docs.select(*[F.col(f"`{c}`").alias(f"__{i}") for i, c in enumerate(columns)], F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    d = with_spans(inner, fit(docs, sample))
    tags = "array(" + ", ".join(f"'[{k.upper()}]'" for k in ADDED_KINDS) + ")"
    step = f"""(acc, s) -> CASE WHEN s.start >= acc.at THEN named_struct('at', s.end, 'out', concat(acc.out, array(substr(text, acc.at + 1, s.start - acc.at), {tags}[s.k])))
               ELSE named_struct('at', greatest(acc.at, s.end), 'out', acc.out) END"""
    redone = F.expr(f"CASE WHEN size(spans) = 0 THEN text ELSE aggregate(spans, named_struct('at', 0, 'out', CAST(array() AS array<string>)), {step}, acc -> concat(array_join(acc.out, ''), substr(text, acc.at + 1))) END")
    at = columns.index("text")
    return d.select(*[(F.when(F.col(f"__{i}").isNotNull(), redone) if i == at else F.col(f"__{i}")).alias(c) for i, c in enumerate(columns)])
