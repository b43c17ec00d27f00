"""Personal data by weak supervision: labelers vote, EM weighs them, a span classifier decides (DataFrame functions only).

Candidates come from patterns, strict ones (the base spans) and loose ones. Each candidate gets a vote of +1, 0 or -1
from four labelers: its shape, a checksum or range test, a gazetteer, and the words before it. What EM and the
classifier need of the corpus is one count for each vote and feature pattern, a table whose size is bounded by the
number of patterns, so both are fitted on the driver on counts of all candidates of all texts.
"""

from __future__ import annotations

import math
from collections import defaultdict

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import text_or_empty, written
from .spans import apart_from, found, joined, placed

KINDS = ("email", "ip", "card", "phone")
#: Base patterns. ``\G`` lets a match start where the last one ended, the lookbehind elsewhere only at the start of a
#: run, which finds the same matches as trying each place of a run would, in time linear in the text.
BASE = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
LOOSE = {
    "email": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]{1,64}\x20?[(\[]at[)\]]\x20?[A-Za-z0-9-]{1,63}(?:\x20?(?:[(\[]dot[)\]]|\.)\x20?[A-Za-z0-9-]{2,63}){1,4}",
    "phone": r"(?<![0-9+().-])(?:\([0-9]{3}\)\x20?|[0-9]{3}[\x20.-])[0-9]{3}[\x20.-][0-9]{4}(?![0-9.-])",
}
#: Gazetteers and context words: fixed values.
TOP_DOMAINS = ("com", "org", "net", "edu", "gov", "io", "info", "de", "fr", "es", "uk", "eu", "us", "co")
CARD_STARTS = ("34", "37", "4", "51", "52", "53", "54", "55", "60", "65")
PHONE_STARTS = ("1", "33", "34", "44", "49", "39", "41", "43", "31", "32", "7", "81", "86", "91", "55", "52")
CONTEXT = {
    "email": r"(?i)(?:e-?mail|contact|write|reach|correo|courriel|kontakt)",
    "ip": r"(?i)(?:\bip\b|address|host|server|login|adresse|direcci)",
    "card": r"(?i)(?:card|visa|credit|payment|karte|carte|tarjeta)",
    "phone": r"(?i)(?:phone|tel\b|tel[.:]|call|mobile|fax|anruf|appel|llam)",
}
AGAINST = r"(?i)(?:version|isbn|invoice|order|release|build|serial)"
WIDTH = 24


def luhn(digits: Column) -> Column:
    n = F.length(digits)
    sums = F.aggregate(
        F.transform(F.split(digits, ""), lambda d, i: F.when((n - i) % 2 == 0, F.expr("0") + d.cast("int") * 2 - F.when(d.cast("int") > 4, 9).otherwise(0)).otherwise(d.cast("int"))),
        F.lit(0),
        lambda a, b: a + b,
    )
    return sums % 10 == 0


def holds(kind: str, v: Column) -> Column:
    """The check of a base match."""
    digits = F.regexp_replace(v, "[^0-9]", "")
    if kind == "ip":
        return F.forall(F.split(v, r"\."), lambda p: F.length(F.regexp_replace(p, "^0+(?=[0-9])", "")) <= 3) & F.forall(
            F.split(v, r"\."), lambda p: F.coalesce(F.substring(F.regexp_replace(p, "^0+(?=[0-9])", ""), 1, 4).try_cast("int"), F.lit(999)) <= 255
        )
    if kind == "card":
        return F.when(F.length(digits).between(14, 19), luhn(digits)).otherwise(False)
    if kind == "phone":
        return F.length(digits).between(10, 15)
    return F.lit(True)


def votes(kind: str, v: Column, before: Column, base: Column) -> tuple[Column, ...]:
    """shape, test, gazetteer and context, each -1, 0 or 1."""
    digits = F.regexp_replace(v, "[^0-9]", "")
    sign = lambda yes, no: F.when(yes, 1).when(no, -1).otherwise(0)
    never = F.lit(False)
    context = sign(before.rlike(CONTEXT[kind]), before.rlike(AGAINST))
    shape = sign(base, ~base)
    if kind == "email":
        domain = F.lower(F.regexp_extract(v, r"([A-Za-z0-9-]+)$", 1))
        return shape, sign(v.rlike(r"^[A-Za-z0-9]") & ~v.contains(".."), v.contains("..")), sign(domain.isin(*TOP_DOMAINS), F.length(domain) < 2), context
    if kind == "ip":
        return shape, sign(holds("ip", v), ~holds("ip", v)), sign(never, v.rlike(r"^(?:0|127|255)\.")), context
    if kind == "card":
        test = F.when(F.length(digits).between(13, 19), luhn(digits)).otherwise(False)
        return shape, sign(test, ~test), sign(F.length(digits).between(13, 19) & digits.rlike(f"^(?:{'|'.join(CARD_STARTS)})"), F.length(digits) < 13), context
    return shape, sign(F.length(digits).between(10, 15), ~F.length(digits).between(7, 15)), sign(digits.rlike(f"^(?:{'|'.join(PHONE_STARTS)})"), never), context


CANDIDATE = "array<struct<s:int,rank:int,e:int,kind:string,base:boolean,pattern:string>>"


def candidates(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """``docs`` without its text and with ``candidates``: place, kind, whether a base span, and the vote pattern.

    Null and empty texts have none. A loose candidate that overlaps a base span of its kind is dropped.
    """
    text = F.col("__pii_text")
    rows = docs.withColumn("__pii_text", text_or_empty(text_col))
    hits = {("base", k): p for k, p in BASE.items()} | {("loose", k): p for k, p in LOOSE.items()}
    rows = rows.withColumns({f"__pii_{w}_{k}": found(text, p) for (w, k), p in hits.items()})

    def made(where: str, kind: str) -> Column:
        raw, pattern = F.col(f"__pii_{where}_{kind}"), hits[where, kind]

        def one(x: Column) -> Column:
            base = holds(kind, x["v"]) if where == "base" else F.lit(False)
            size = F.length(x["v"])
            length = F.when(size < 12, "a").when(size < 17, "b").when(size < 26, "c").otherwise("d")
            split = F.when(x["v"].rlike(r"[\x20().-]"), "y").otherwise("n")
            vote = F.concat_ws(",", *(c.cast("string") for c in votes(kind, x["v"], x["b"], base)))
            return F.struct(
                x["s"].alias("s"), F.lit(KINDS.index(kind)).alias("rank"), x["e"].alias("e"), F.lit(kind).alias("kind"), base.alias("base"), F.concat_ws("|", F.lit(kind), vote, length, split).alias("pattern")
            )

        worth = F.exists(raw, lambda v: F.length(F.regexp_replace(v, "[^0-9]", "")) >= 13) if kind == "card" else F.size(raw) > 0
        every = placed(text, raw, pattern, WIDTH)
        if kind == "card":
            every = F.filter(every, lambda x: F.length(F.regexp_replace(x["v"], "[^0-9]", "")) >= 13)
        return F.when(worth, F.transform(every, one)).otherwise(F.array().cast(CANDIDATE))

    rows = rows.withColumns({f"__pii_c_{w}_{k}": made(w, k) for w, k in hits})
    clear = {k: apart_from(F.col(f"__pii_c_loose_{k}"), F.filter(f"__pii_c_base_{k}", lambda y: y["base"])) for k in LOOSE}
    rows = rows.withColumns({f"__pii_c_loose_{k}": c for k, c in clear.items()})
    return rows.select(*(c for c in docs.columns if c not in (text_col, "candidates")), F.concat(*(F.col(f"__pii_c_{w}_{k}") for w, k in hits)).alias("candidates"))


def pattern_counts(found_rows: DataFrame) -> dict[str, int]:
    """One count for each pattern: at most kinds x 3**4 votes x lengths x separators of them, whatever the corpus."""
    most = len(KINDS) * 3**4 * 4 * 2
    rows = found_rows.select(F.explode("candidates.pattern").alias("pattern")).groupBy("pattern").agg(F.count(F.lit(1)).alias("n")).limit(most).collect()
    return {r["pattern"]: r["n"] for r in rows}


def em_reliabilities(counts: dict[str, int], rounds: int = 30) -> dict[str, float]:
    """Posterior of each (kind, votes): two classes, labelers independent given the class, smoothed, by EM on counts."""
    rows: dict[tuple[str, tuple[int, ...]], int] = defaultdict(int)
    for pattern, n in counts.items():
        kind, vote, _, _ = pattern.split("|")
        rows[kind, tuple(int(x) for x in vote.split(","))] += n
    post = {kv: min(0.95, max(0.05, 0.5 + 0.2 * sum(kv[1]))) for kv in rows}
    for _ in range(rounds):
        prior: dict[tuple[str, int], float] = defaultdict(lambda: 1.0)
        seen: dict[tuple[str, int, int, int], float] = defaultdict(lambda: 1.0)
        for (kind, vote), n in rows.items():
            p = post[kind, vote]
            for c, w in ((1, p * n), (0, (1 - p) * n)):
                prior[kind, c] += w
                for i, x in enumerate(vote):
                    seen[kind, c, i, x] += w
        for (kind, vote), _n in rows.items():
            logs = []
            for c in (0, 1):
                total = prior[kind, c]
                # a labeler's vote for the class is taken to be more likely in that class than against it
                part = sum(math.log(seen[kind, c, i, x] / sum(seen[kind, c, i, y] for y in (-1, 0, 1))) for i, x in enumerate(vote) if x)
                logs.append(math.log(total) + part)
            post[kind, vote] = 1 / (1 + math.exp(max(-60.0, min(60.0, logs[0] - logs[1]))))
    return {f"{k}|{','.join(map(str, v))}": p for (k, v), p in post.items()}


def features(pattern: str) -> list[str]:
    kind, vote, length, split = pattern.split("|")
    return ["bias", kind, f"{kind}:{length}", f"{kind}:{split}", *(f"{kind}:{i}:{x}" for i, x in enumerate(vote.split(",")))]


def span_classifier(counts: dict[str, int], soft: dict[str, float], steps: int = 300, rate: float = 0.5) -> dict[str, float]:
    """Logistic weights on span features, fitted to EM's posteriors, each pattern weighing log(1 + its count)."""
    weight: dict[str, float] = defaultdict(float)
    rows = [(features(p), soft["|".join(p.split("|")[:2])], math.log1p(n)) for p, n in counts.items()]
    whole = sum(n for _, _, n in rows) or 1.0
    for _ in range(steps):
        grad: dict[str, float] = defaultdict(float)
        for fs, y, n in rows:
            z = max(-40.0, min(40.0, sum(weight[f] for f in fs)))
            gap = (1 / (1 + math.exp(-z)) - y) * n / whole
            for f in fs:
                grad[f] += gap
        for f, g in grad.items():
            weight[f] -= rate * (g + 1e-4 * weight[f])
    return dict(weight)


def accepted_patterns(counts: dict[str, int], threshold: float = 0.9) -> set[str]:
    """Patterns that the classifier calls personal data, and those whose context is for it and whose test isn't against it."""
    weight = span_classifier(counts, em_reliabilities(counts))
    good = set()
    for p in counts:
        z = sum(weight.get(f, 0.0) for f in features(p))
        test, context = (int(p.split("|")[1].split(",")[i]) for i in (1, 3))
        if 1 / (1 + math.exp(-max(-60.0, min(60.0, z)))) >= threshold or (test >= 0 and context == 1):
            good.add(p)
    return good


def personal_data(docs: DataFrame, text_col: str = "text", threshold: float = 0.9) -> DataFrame:
    """``docs`` without its text, with ``base_spans`` and ``spans``, arrays of (s, rank, e, kind, ...).

    Base spans always stay; candidates of patterns that ``accepted_patterns`` gives join them. Texts that are
    null or empty have no spans, repeated rows have the same spans each, an empty table gives no rows.
    """
    rows = written(candidates(docs, text_col), "candidates")
    good = sorted(accepted_patterns(pattern_counts(rows), threshold))
    base = F.filter("candidates", lambda x: x["base"])
    every = F.filter("candidates", lambda x: x["base"] | x["pattern"].isin(*good)) if good else base
    return rows.withColumns({"base_spans": base, "spans": every}).drop("candidates")


def personal_data_digest(docs: DataFrame) -> DataFrame:
    """Counts of base spans, their digest and all spans of every row."""
    rows = personal_data(docs.select("doc_id", "text"))
    count = lambda k: F.size(F.filter("base_spans", lambda x: x["kind"] == k)).cast("long").alias(f"n_{k}")
    return rows.select("doc_id", *map(count, KINDS), F.sha2(joined(F.col("base_spans")).cast("binary"), 256).alias("base_sha256"), joined(F.col("spans")).alias("spans"))
