"""Personal data by weak supervision, in DataFrame functions only.

Base spans of four kinds (email, ip, card, phone) come from strict patterns and
always stay. Besides, one looser pattern names candidates; regex, gazetteer and
context labelers vote on each (1 personal, 0 not, null abstains). The vote
patterns of all documents are counted; their number is bounded by the labelers,
not by the data. Expectation-maximisation over these counts estimates each
labeler's reliability, its posteriors train a logistic span classifier on the
votes and the span's shape, and the classifier's expression is applied to every
candidate. Accepted candidates that touch no base span are added as kind
``other``.

Offsets are code points, end exclusive. A null text is empty and has no span. If
there is no candidate at all, nothing is added. Repeated rows are treated alike.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .arrays import let, running_max, running_sum, substrings

#: The strict patterns with possessive loops. A match begins where
#: the last one ended or where its run of characters begins, so a long run is read once.
_LOCAL, _LABEL = "[A-Za-z0-9._%+-]", "[A-Za-z0-9-]"
BASE = {
    "email": rf"(?:\G|(?<!{_LOCAL})){_LOCAL}++@{_LABEL}++(?:\.{_LABEL}++)++",
    "ip": r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9]++(?:[\x20-][0-9]++)*+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
_GUARD = {"email": "@", "ip": r"[0-9]\.[0-9]", "card": r"[0-9](?:[\x20-]?[0-9]){12}", "phone": r"\+[0-9]"}

#: Candidates: anything around an @, and long runs of digits with separators.
_RUN = r"[^\s@<>()\[\]\",;:]"
CANDIDATE = rf"(?:\G|(?<!{_RUN})){_RUN}++@{_RUN}++|(?:\G|(?<![0-9])|(?<![0-9][().\x20-]))[+(]?+[0-9](?:[().\x20-]{{0,2}}+[0-9]){{6,}}+"

#: The gazetteers and context words.
TOP_DOMAINS = "com|org|net|edu|gov|info|io|de|fr|es|uk|eu|example"
CALLING_CODES = "1|7|20|27|3[0-9]|4[0-9]|5[1-8]|6[0-6]|8[1246]|9[0-58]"
CUES = "mail|e-mail|contact|phone|tel|call|mobile|fax|card|visa|ip|addr|kontakt|telefon|courriel|correo|tarjeta|carte"
COUNTERCUES = "version|page|isbn|order|invoice|section|figure|table|seite|pagina|numéro"


_SPAN = "array<struct<s:int,e:int,m:string,before:string,after:string>>"


def found(text: Column, pattern: str, guard: str) -> Column:
    """array<struct(s, e, m, before, after)>: leftmost non-overlapping matches; the gap before each gives its place.

    ``before`` is the end of that gap, ``after`` the beginning of the next one.
    """
    whole = F.lit(rf"\G([\s\S]*?)({pattern})")

    def placed(x: Column) -> Column:
        ends = running_sum(F.transform(x["gaps"], F.length))

        def one(gap: Column, i: Column) -> Column:
            m = F.get(x["matches"], i)
            before = F.right(F.left(gap, F.length(gap) - F.length(m)), F.lit(32))
            return F.struct(gap.alias("gap"), m.alias("m"), before.alias("before"), F.left(F.get(x["gaps"], i + 1), F.lit(2)).alias("after"))

        def at(y: Column, end: Column) -> Column:
            after = F.coalesce(y["after"], text.substr((end + 1).cast("int"), F.lit(2)))
            return F.struct((end - F.length(y["m"])).cast("int").alias("s"), end.cast("int").alias("e"), y["m"].alias("m"), y["before"].alias("before"), after.alias("after"))

        return F.zip_with(F.transform(x["gaps"], one), ends, at)

    pieces = F.struct(F.regexp_extract_all(text, whole, F.lit(0)).alias("gaps"), F.regexp_extract_all(text, whole, F.lit(2)).alias("matches"))
    has = F.contains(text, F.lit(guard)) if guard.isalnum() or guard == "@" else text.rlike(guard)
    return F.when(has, let(pieces, placed)).otherwise(F.expr(f"cast(array() as {_SPAN})"))


def digits(c: Column) -> Column:
    return F.regexp_replace(c, "[^0-9]", "")


def luhn(c: Column) -> Column:
    """Whether a string of digits passes Luhn's check."""
    marks = F.transform(F.split(F.reverse(c), ""), lambda d, i: F.when(i % 2 == 0, d.cast("int")).otherwise((d.cast("int") * 2) % 10 + F.floor(d.cast("int") / 5).cast("int")))
    return F.aggregate(F.filter(marks, lambda x: x.isNotNull()), F.lit(0), lambda a, x: a + x) % 10 == 0


def _octets(m: Column) -> Column:
    return F.forall(F.split(m, r"\."), lambda p: p.rlike("^0*(?:[0-9]{1,2}|1[0-9]{2}|2[0-4][0-9]|25[0-5])$"))


def _valid(kind: str, m: Column) -> Column:
    n = F.length(digits(m))
    return {"email": F.lit(True), "ip": _octets(m), "card": n.between(13, 19) & luhn(digits(m)), "phone": n.between(9, 15)}[kind]


def base_spans(text: Column) -> Column:
    """array<struct(k, s, e)>: kinds numbered as listed, in order of kind and start."""

    def of(k: int, kind: str) -> Column:
        good = F.filter(found(text, BASE[kind], _GUARD[kind]), lambda x: _valid(kind, x["m"]))
        return F.transform(good, lambda x: F.struct(F.lit(k).alias("k"), x["s"].alias("s"), x["e"].alias("e")))

    return F.concat(*[of(k, kind) for k, kind in enumerate(BASE)])


def _vote(yes: Column, no: Column | None = None) -> Column:
    out = F.when(yes, F.lit(1))
    return out.when(no, F.lit(0)) if no is not None else out


def labelers(m: Column, before: Column, after: Column) -> dict[str, Column]:
    """Votes on one candidate."""
    num, at = digits(m), F.contains(m, F.lit("@"))
    n = F.length(num)
    low = F.lower(before)
    edge = before.rlike(r"[\p{L}0-9_/=\"-]$") | after.rlike(r"^[\p{L}0-9_/=\"-]")
    return {
        "regex_mail": _vote(m.rlike(rf"{_LABEL}@{_LABEL}+\.[A-Za-z]{{2,}}"), at),
        "regex_card": _vote(~at & n.between(13, 19) & luhn(num), ~at & n.between(13, 19)),
        "regex_phone": _vote(~at & m.rlike(r"^(?:\+|\(|[0-9]{3}[ .-])") & n.between(9, 15) & m.rlike("[ ().-]"), ~at & (n < 9)),
        "regex_ip": _vote(~at & m.rlike(r"^[0-9]+(?:\.[0-9]+){3}$") & _octets(m), ~at & m.rlike(r"^[0-9]+(?:\.[0-9]+)+$")),
        "gazetteer_domain": _vote(at & m.rlike(rf"\.(?:{TOP_DOMAINS})\b"), at),
        "gazetteer_code": _vote(~at & m.rlike(rf"^\+(?:{CALLING_CODES})\b"), m.startswith("+")),
        "gazetteer_issuer": _vote(~at & n.between(13, 19) & num.rlike("^(?:4|5[1-5]|3[47]|6011)"), ~at & n.between(13, 19)),
        "context_cue": _vote(low.rlike(rf"\b(?:{CUES})\b")),
        "context_counter": _vote(F.lit(False), low.rlike(rf"\b(?:{COUNTERCUES})\b")),
        "context_edge": _vote(~edge, edge),
    }


NAMES = ("regex_mail", "regex_card", "regex_phone", "regex_ip", "gazetteer_domain", "gazetteer_code", "gazetteer_issuer", "context_cue", "context_counter", "context_edge")


def candidates(text: Column) -> Column:
    """array<struct(s, e, votes, shape)>; votes holds a digit per labeler (2: abstains)."""
    raw = found(text, CANDIDATE, r"@|[0-9](?:[().\x20-]{0,2}[0-9]){6}")

    def one(x: Column) -> Column:
        votes = labelers(x["m"], x["before"], x["after"])
        n = F.length(digits(x["m"]))
        shape = F.concat(F.when(F.contains(x["m"], F.lit("@")), "a").otherwise("d"), F.least(F.floor(n / 4), F.lit(6)).cast("string"))
        return F.struct(x["s"].alias("s"), x["e"].alias("e"), F.concat(*[F.coalesce(votes[v].cast("string"), F.lit("2")) for v in NAMES]).alias("votes"), shape.alias("shape"))

    return F.transform(raw, one)


@dataclass(frozen=True)
class Reliability:
    """What EM found: the prior of personal data, and per labeler P(votes 1 | class, votes at all)."""

    prior: float
    given: tuple[tuple[float, float], ...]

    def posterior(self, votes: str) -> float:
        """An abstention says nothing; every cast vote multiplies the odds."""
        odds = math.log(self.prior / (1 - self.prior))
        for (no, yes), v in zip(self.given, votes, strict=True):
            if v != "2":
                odds += math.log(yes / no) if v == "1" else math.log((1 - yes) / (1 - no))
        return 1 / (1 + math.exp(-max(-60.0, min(60.0, odds))))


def estimate(counts: dict[str, int], rounds: int = 60, share: float = 0.1, trust: float = 0.8) -> Reliability:
    """EM over counted vote patterns, begun from the majority of the votes cast.

    Prior mass of ``share`` of the candidates says that a labeler is right with
    probability ``trust``; it keeps the classes' meaning on few candidates too.
    """
    post = {v: (v.count("1") + 1) / (v.count("1") + v.count("0") + 2) for v in counts}
    total = sum(counts.values())
    mass = max(2.0, share * total)
    out = Reliability(0.5, ((1 - trust, trust),) * len(NAMES))
    for _ in range(rounds):
        given = []
        for j in range(len(NAMES)):
            both = []
            for c, right in ((0, 1 - trust), (1, trust)):
                cast = [(n * (post[v] if c else 1 - post[v]), v[j] == "1") for v, n in counts.items() if v[j] != "2"]
                both.append((mass * right + sum(w for w, one in cast if one)) / (mass + sum(w for w, _ in cast)))
            given.append(tuple(both))
        out = Reliability((mass + sum(n * post[v] for v, n in counts.items())) / (2 * mass + total), tuple(given))
        new = {v: out.posterior(v) for v in counts}
        if max((abs(new[v] - post[v]) for v in counts), default=0.0) < 1e-9:
            break
        post = new
    return out


def _inputs(votes: str, shape: str) -> list[str]:
    return ["bias", f"shape={shape}"] + [f"{NAMES[j]}={v}" for j, v in enumerate(votes) if v != "2"]


def train(counts: dict[tuple[str, str], int], steps: int = 400, rate: float = 0.5, decay: float = 1e-3) -> dict[str, float]:
    """Weights of the span classifier: logistic regression on EM's posteriors, by full gradient with momentum."""
    by_votes: dict[str, int] = {}
    for (votes, _), n in counts.items():
        by_votes[votes] = by_votes.get(votes, 0) + n
    how = estimate(by_votes)
    rows = [(_inputs(v, s), how.posterior(v), n) for (v, s), n in sorted(counts.items())]
    total = sum(n for *_, n in rows)
    weight = dict.fromkeys((x for xs, *_ in rows for x in xs), 0.0)
    speed = dict.fromkeys(weight, 0.0)
    for _ in range(steps):
        grad = {k: decay * w for k, w in weight.items()}
        for xs, y, n in rows:
            p = 1 / (1 + math.exp(-max(-60.0, min(60.0, sum(weight[x] for x in xs)))))
            for x in xs:
                grad[x] += (p - y) * n / total
        for k in weight:
            speed[k] = 0.9 * speed[k] - rate * grad[k]
            weight[k] += speed[k]
    return weight


def _score(votes: Column, shape: Column, weight: dict[str, float]) -> Column:
    """The classifier's log-odds as an expression."""
    out = F.lit(weight.get("bias", 0.0))
    for name, w in sorted(weight.items()):
        head, _, value = name.partition("=")
        if head == "shape":
            out = out + F.when(shape == value, F.lit(w)).otherwise(F.lit(0.0))
        elif head in NAMES:
            out = out + F.when(F.substring(votes, NAMES.index(head) + 1, 1) == value, F.lit(w)).otherwise(F.lit(0.0))
    return out


def learn(docs: DataFrame, text_col: str = "text") -> dict[str, float]:
    """Classifier weights from the vote patterns of all documents (at most 3^labelers rows reach the driver)."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    got = docs.select(F.explode(candidates(text)).alias("c")).groupBy("c.votes", "c.shape").agg(F.count("*").alias("n")).collect()
    return train({(r.votes, r.shape): r.n for r in got}) if got else {}


_FAR = 1 << 40  # beyond every place

#: Names of the kinds in their order; ``other`` holds what the method adds.
KINDS = (*BASE, "other")


def find_personal_data(docs: DataFrame, weight: dict[str, float] | None = None, threshold: float = 0.6, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: doc_id, text, base and spans (array of struct k, s, e; k numbers KINDS)."""
    weight = learn(docs, text_col) if weight is None else weight
    src = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    return src.select("doc_id", "text", base_spans(F.col("text")).alias("base")).select("doc_id", "text", "base", with_added(F.col("base"), F.col("text"), weight, threshold).alias("spans"))


def with_spans(docs: DataFrame, weight: dict[str, float], threshold: float = 0.6, text_col: str = "text") -> DataFrame:
    """The rows, a null text made empty, with spans added (a column of this name is replaced)."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    return docs.withColumn(text_col, text).withColumn("spans", let(base_spans(F.col(text_col)), lambda base: with_added(base, F.col(text_col), weight, threshold)))


def with_added(base: Column, text: Column, weight: dict[str, float], threshold: float) -> Column:
    """Base spans and the candidates that the classifier accepts and that touch none of them."""
    if not weight:
        return base
    least = math.log(threshold / (1 - threshold))
    good = F.filter(candidates(text), lambda c: _score(c["votes"], c["shape"], weight) >= least)

    def free(x: Column) -> Column:
        # Accepted candidates and base spans in one order; one touches another if it starts before the furthest end so far,
        # or reaches beyond the next base span's start.
        line = F.array_sort(F.concat(F.transform(base, lambda b: F.struct(b["s"].alias("s"), F.lit(0).alias("c"), b["e"].alias("e"))), F.transform(x, lambda c: F.struct(c["s"].alias("s"), F.lit(1).alias("c"), c["e"].alias("e")))))
        reach = running_max(F.transform(line, lambda y: F.when(y["c"] == 0, y["e"]).otherwise(F.lit(0))))
        back = running_max(F.transform(F.reverse(line), lambda y: F.when(y["c"] == 0, F.lit(_FAR) - y["s"]).otherwise(F.lit(0))))
        both = F.zip_with(F.zip_with(line, reach, lambda y, r: F.struct(y.alias("y"), r.alias("r"))), F.reverse(back), lambda y, n: F.struct(y["y"].alias("y"), y["r"].alias("r"), (F.lit(_FAR) - n).alias("n")))
        kept = F.filter(both, lambda y: (y["y"]["c"] == 1) & (y["r"] <= y["y"]["s"]) & (y["n"] >= y["y"]["e"]))
        return F.transform(kept, lambda y: F.struct(F.lit(len(BASE)).alias("k"), y["y"]["s"].alias("s"), y["y"]["e"].alias("e")))

    return F.concat(base, let(good, lambda x: F.when(F.size(x) == 0, F.expr("cast(array() as array<struct<k:int,s:int,e:int>>)")).otherwise(let(x, free))))


def listed(spans: Column) -> Column:
    """kind:start:end joined by commas."""
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", F.get(names, x["k"]), x["s"].cast("string"), x["e"].cast("string"))), ",")


def personal_data_digest(docs: DataFrame) -> DataFrame:
    """op10: counts and digest of the base spans, and all spans."""
    out = find_personal_data(docs)
    count = lambda k: F.size(F.filter("base", lambda x: x["k"] == k)).cast("long").alias(f"n_{KINDS[k]}")
    return out.select("doc_id", *[count(k) for k in range(4)], F.sha2(listed(F.col("base")), 256).alias("base_sha256"), listed(F.col("spans")).alias("spans"))


def masked(text: Column, spans: Column) -> Column:
    """The text with each span (overlapping ones as one) replaced by its kind in brackets."""
    names = F.array(*[F.lit(k.upper()) for k in KINDS])
    order = F.array_sort(F.transform(spans, lambda x: F.struct(x["s"].alias("s"), x["e"].alias("e"), x["k"].alias("k"))))

    def of(line: Column) -> Column:
        reach = running_max(F.transform(line, lambda x: x["e"]))
        return let(reach, lambda ends: cut(line, ends))

    def cut(line: Column, ends: Column) -> Column:
        # The text before each span that begins beyond all earlier ones, then its kind.
        at = lambda i: F.coalesce(F.get(ends, i - 1), F.lit(0).cast("long"))
        gaps = F.filter(F.transform(line, lambda x, i: F.struct(at(i).alias("start"), x["s"].cast("long").alias("end"), x["k"].alias("k"))), lambda g: g["end"] >= g["start"])
        shown = lambda gs: F.array_join(F.zip_with(substrings(text, gs), gs, lambda t, g: F.concat(t, F.lit("["), F.get(names, g["k"]), F.lit("]"))), "")
        return F.concat(let(gaps, shown), text.substr((F.element_at(ends, -1) + 1).cast("int"), F.lit(2147483647)))

    return F.when(F.size(spans) == 0, text).otherwise(let(order, of))
