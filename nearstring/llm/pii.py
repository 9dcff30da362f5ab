"""Personal data: fixed base patterns, and candidates chosen by boosted trees.

Base spans come from four fixed patterns with their validity tests. Beyond them,
generators of high recall propose overlapping spans of looser formats; boosted
trees judge each by its format and its context, and the lowest threshold of
sufficient calibrated precision decides. Base spans always stay; a chosen
candidate that overlaps a base span adds nothing.

The trees learn without labels from every document: base matches and rewritten
forms of them (other separators, no country code, spelled-out signs) are
examples for, proposals that fail the tests and made-up dates, versions and
numbers are examples against. Proposals that pass may be real data and are no
examples. Equal examples are counted where they arise, and all of them weigh in
trees and thresholds with their features as they are: none is drawn, none rounded.
Trees read no more of a feature than between which two of their cuts it lies, so many
examples are told apart by that alone, and if they are still too many for the driver,
the sums that trees grow from are made where they lie. The model is the same by each way.

Defined results: null and empty texts have no spans. Offsets are code points, end
exclusive. Repeated rows give equal results, empty tables no rows; extra columns
are ignored. Every pattern runs in time linear in the text.
"""

from __future__ import annotations

import hashlib
import random
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ._common import Shipped, discard, pieces, save, table
from .boosting import Rows, Tree, Trees, boost, grown, quantiles, shares

#: Kinds in the order that results list them. Fixed values.
KINDS = ("email", "ip", "card", "phone")
Span = tuple[int, int, str]  # start, end, kind

LOCAL = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-"
DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)+")
IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
CARD = re.compile(r"(?<![0-9])[0-9](?:[ -]?[0-9])++")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
DIGIT = re.compile(r"[0-9]")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i % 2:
            d = 2 * d - 9 * (d > 4)
        total += d
    return total % 10 == 0


def _digits(text: str) -> str:
    return "".join(DIGIT.findall(text))


def _emails(t: str) -> Iterator[Span]:
    at, pos = t.find("@"), 0
    while at >= 0:
        before = t[pos:at]
        start = pos + len(before.rstrip(LOCAL))
        m = DOMAIN.match(t, at + 1) if start < at else None
        if m:
            yield start, m.end(), "email"
        pos = m.end() if m else at + 1
        at = t.find("@", pos)


def valid_ip(match: str) -> bool:
    return all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in match.split("."))


def base_spans(text: str | None) -> list[Span]:
    """All base spans by start, then kind as listed."""
    t = text or ""
    found = list(_emails(t)) if "@" in t else []
    if DIGIT.search(t):
        found += [(*m.span(), "ip") for m in IP.finditer(t) if valid_ip(m[0])]
        found += [(*m.span(), "card") for m in CARD.finditer(t) if 14 <= len(d := _digits(m[0])) <= 19 and luhn(d)]
        if "+" in t:
            found += [(*m.span(), "phone") for m in PHONE.finditer(t) if 10 <= len(_digits(m[0])) <= 15]
    return sorted(found, key=lambda s: (s[0], KINDS.index(s[2]), s[1]))


#: Looser formats, one or more for each kind; a kind's proposals may overlap those of others.
LOOSE = (
    ("email", re.compile(r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]{1,64}+ ?(?:\(at\)|\[at\]|\{at\}|＠| at )(?: ?[A-Za-z0-9-]{1,63}+ ?(?:\(dot\)|\[dot\]|\{dot\}|\.| dot ) ?){1,4}[A-Za-z]{2,24}(?![A-Za-z])", re.I)),
    ("phone", re.compile(r"(?<![0-9A-Za-z.+-])(?:\(?[0-9]{2,5}+\)?[ ./-]{1,2}){1,5}[0-9]{2,8}(?![0-9A-Za-z])")),
    ("phone", re.compile(r"(?<![0-9A-Za-z.+-])00[0-9]{8,13}(?![0-9A-Za-z])")),
    ("card", re.compile(r"(?<![0-9A-Za-z.+-])[0-9]{4}(?:[ ./_-]?[0-9]{4}){2}[ ./_-]?[0-9]{2,7}(?![0-9A-Za-z])")),
    ("ip", re.compile(r"(?<![0-9A-Za-z.:])[0-9]{1,3}(?:(?:\[\.\]|\(\.\)| ?\. ?)[0-9]{1,3}){3}(?![0-9A-Za-z:]|\.[0-9])")),
    ("ip", re.compile(r"(?<![0-9A-Za-z:])(?:[0-9A-Fa-f]{1,4}:){7}[0-9A-Fa-f]{1,4}(?![0-9A-Za-z:])")),
)
AT_SIGN = re.compile(r"[(\[{]at[)\]}]| at |＠", re.I)
#: Words that announce each kind. Fixed values.
HINTS = {
    "email": ("mail", "contact", "write"),
    "ip": ("ip", "host", "server", "address"),
    "card": ("card", "visa", "master", "amex", "credit"),
    "phone": ("tel", "phone", "call", "mobile", "fax"),
}


def proposals(t: str) -> list[Span]:
    has_digit = DIGIT.search(t) is not None
    found = {}
    for kind, pattern in LOOSE:
        if kind == "email":
            if not AT_SIGN.search(t):
                continue
        elif not has_digit:
            continue
        for m in pattern.finditer(t):
            found[(*m.span(), kind)] = None
    return list(found)


DATE = re.compile(r"(?:19|20)[0-9]{2}[ ./-]{1,2}[0-9]{1,2}[ ./-]{1,2}[0-9]{1,2}(?![0-9])|[0-9]{1,2}[ ./-]{1,2}[0-9]{1,2}[ ./-]{1,2}(?:19|20)[0-9]{2}(?![0-9])")
MARKED = re.compile(r"[(\[{](?:at|dot)[)\]}]|＠| dot ", re.I)


def plausible(s: str, kind: str) -> bool:
    """Whether a proposal passes the test of its kind: signs spelled out as such, digits and no date, Luhn, octets."""
    digits = _digits(s)
    if kind == "email":
        return MARKED.search(s) is not None
    if kind == "phone":
        return 10 <= len(digits) <= 15 and not DATE.match(s)
    if kind == "card":
        return 14 <= len(digits) <= 19 and luhn(digits)
    return ":" in s or all(int(p) <= 255 for p in re.findall(r"[0-9]+", s))


def describe(t: str, span: Span) -> list[float]:
    """Format and context features of one candidate."""
    a, b, kind = span
    s, before, after = t[a:b], t[max(0, a - 24) : a].lower(), t[b : b + 12].lower()
    digits = _digits(s)
    groups = re.findall(r"[0-9]+", s) or [""]
    sizes = [len(g) for g in groups]
    return [
        float(KINDS.index(kind)), len(s), len(digits), len(groups), min(sizes), max(sizes), sizes[0], sizes[-1], s.count(" "), s.count("-"), s.count("."), s.count("/"), s.count("("), s.count(":"),
        float(luhn(digits)) if digits else -1.0, max((int(g) for g in groups if 0 < len(g) < 10), default=0), float(s[:1] in "+0"), float("[" in s or "{" in s or "(at" in s.lower()),
        sum(c.isalpha() for c in s), len(set(digits)), float(any(h in before for h in HINTS[kind])), float(before[-1:].isalnum()), float(before[-1:] in "$€£#%"), float(after[:1].isalnum()), float(after[:1] in "%$€£"),
        float(len(groups) == 3 and (sizes[0] == 4 and groups[0][:2] in ("19", "20") or sizes[-1] == 4 and groups[-1][:2] in ("19", "20"))),
    ]


def _rewritten(t: str, span: Span, rnd: random.Random) -> tuple[str, Span] | None:
    """The same datum in a looser format, in its own context; None where the kind has none."""
    a, b, kind = span
    s = t[a:b]
    if kind == "email":
        s = DIGIT.sub("", s).replace(".@", "@") if rnd.random() < 0.5 else s
        s = s.replace("@", rnd.choice([" (at) ", "[at]", "(at)"]))
        s = s.replace(".", rnd.choice([".", " (dot) ", "[dot]"])) if rnd.random() < 0.6 else s
    elif kind == "phone":
        d = _digits(s)[-10:]
        mid = rnd.choice([" ", "-", "."])
        s = rnd.choice([f"({d[:3]}) {d[3:6]}-{d[6:]}", f"{d[:3]}{mid}{d[3:6]}{mid}{d[6:]}", "00" + _digits(s)])
    elif kind == "card":
        d, mid = _digits(s), rnd.choice([".", "_", "/"])
        s = mid.join(d[i : i + 4] for i in range(0, len(d), 4))
    else:
        s = s.replace(".", rnd.choice(["[.]", "(.)", " . "]))
    left = t[max(0, a - 24) : a]
    return left + s + t[b : b + 12], (len(left), len(left) + len(s), kind)


def _decoy(t: str, span: Span, rnd: random.Random) -> tuple[str, Span]:
    """A date, number or version in the context of a real datum."""
    a, b, _ = span
    n = lambda lo, hi: rnd.randint(lo, hi)
    kind, s = rnd.choice([
        ("phone", f"{n(1900, 2099)}-{n(1, 12):02d}-{n(1, 28):02d}"), ("phone", f"{n(1, 28):02d}/{n(1, 12):02d}/{n(1900, 2099)}"), ("phone", f"{n(10, 99)} {n(10, 999)} {n(10, 999)}"), ("phone", f"{n(10, 99)}.{n(100, 999)}.{n(100, 999)}"),
        ("card", "".join(str(n(0, 9)) for _ in range(n(14, 19)))), ("ip", f"{n(256, 999)} . {n(0, 999)} . {n(0, 999)} . {n(0, 999)}"), ("phone", f"{n(10, 99999)}-{n(10, 99)}"), ("email", f"look at {rnd.choice(['this', 'the'])}.{rnd.choice(['and', 'then'])}"),
    ])
    left = t[max(0, a - 24) : a]
    return left + s + t[b : b + 12], (len(left), len(left) + len(s), kind)


@dataclass(frozen=True)
class Settings:
    """``train_rows``: different examples up to which the driver gets them; more are summed where they lie, with the same result."""

    train_rows: int = 60_000
    precision: float = 0.98
    rounds: int = 40


@dataclass
class Model:
    trees: Trees | None
    thresholds: dict[str, float]


def _overlaps(span: Span, others: list[Span]) -> bool:
    return any(span[0] < b and a < span[1] for a, b, _ in others)


EXAMPLES = "x binary, y double, early boolean, n long"


def _counted(xs: list[bytes], ys: list[float], early: list[bool], ns: list[int]) -> pa.RecordBatch:
    """Each different example once, with its count."""
    found: Counter = Counter()
    for *key, n in zip(xs, ys, early, ns):
        found[tuple(key)] += n
    columns = list(zip(*found)) if found else [[]] * 3
    kinds = (pa.binary(), pa.float64(), pa.bool_())
    return pa.RecordBatch.from_arrays([*(pa.array(c, k) for c, k in zip(columns, kinds)), pa.array(list(found.values()), pa.int64())], names=["x", "y", "early", "n"])


def _examples(batches):
    for batch in pieces(batches, 0):
        xs, ys, early = [], [], []
        for t in batch.column(0).to_pylist():
            if not t:
                continue
            base = base_spans(t)
            rnd = random.Random(len(t) * 1_000_003 + len(base))
            for s in base:
                for own in (_rewritten(t, s, rnd), _rewritten(t, s, rnd)):
                    if own:
                        xs.append(describe(*own))
                        ys.append(1.0)
                xs += [describe(*_decoy(t, s, rnd)) for _ in range(3)]
                ys += [0.0] * 3
            for s in proposals(t):
                if not _overlaps(s, base) and not plausible(t[s[0] : s[1]], s[2]):
                    xs.append(describe(t, s))
                    ys.append(0.0)
            early += [rnd.random() < 0.7 for _ in range(len(xs) - len(early))]
        packed = [r.tobytes() for r in np.array(xs).astype(np.int32)]  # all features are whole numbers
        yield _counted(packed, ys, early, [1] * len(ys))


#: Examples that a task works on at once.
CHUNK = 50_000


def _chunks(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, ...]]:
    """(x, y, early, n) of many batches at once."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        held.append(batch)
        if sum(b.num_rows for b in held) >= CHUNK:
            yield _unpacked(pa.Table.from_batches(held))
            held = []
    if any(b.num_rows for b in held):
        yield _unpacked(pa.Table.from_batches(held))


def _unpacked(rows: pa.Table) -> tuple[np.ndarray, ...]:
    x = np.frombuffer(b"".join(rows["x"].to_pylist()), np.int32).reshape(rows.num_rows, -1)
    return x, *(rows[c].to_numpy() for c in ("y", "early", "n"))


#: Lower binary digits of a value, which are counted only where a cut lies.
LOW = 15


def _values(rows: DataFrame, wanted: list[np.ndarray] | None) -> pa.Table:
    """(feature, value, n): how often each feature has each value without its lower digits, or each whole value among those of ``wanted``."""

    def run(batches):
        for x, _, _, n in _chunks(batches):
            for j, v in enumerate(x.T):
                at = np.full(len(v), True) if wanted is None else np.isin(v >> LOW, wanted[j])
                own, place = np.unique(v[at] >> LOW if wanted is None else v[at], return_inverse=True)
                counts = np.bincount(place, n[at], len(own)).astype(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(own), j, np.int32)), pa.array(own.astype(np.int32)), pa.array(counts)], names=["feature", "value", "n"])

    return rows.mapInArrow(run, "feature int, value int, n long").groupBy("feature", "value").agg(F.sum("n").alias("n")).toArrow()


def _cuts(rows: DataFrame) -> list[np.ndarray]:
    """The cut points that ``boost`` would take from all the rows, found by their higher digits first and then, where a cut lies, by the lower ones."""

    def by_feature(found):
        feature, value, n = (found[c].to_numpy() for c in ("feature", "value", "n"))
        return [(value[feature == j].astype(np.int64), n[feature == j].astype(float)) for j in range(feature.max() + 1)]

    high = by_feature(_values(rows, None))
    wanted = [np.unique(quantiles(v, n, shares())) for v, n in high]
    low = by_feature(_values(rows, wanted))
    out = []
    for (v, n), (own, m), at in zip(high, low, wanted):
        rest = ~np.isin(v, at)
        out.append(np.unique(quantiles(np.append(v[rest] << LOW, own), np.append(n[rest], m), shares())).astype(float))
    return out


def _snapped(cuts: list[np.ndarray]):
    """Each feature but the kind, which comes first, moved up to the cut that ends its bin: the cuts and bins stay what they were."""

    def run(batches):
        for x, y, early, n in _chunks(batches):
            x = x.copy()
            for j, c in enumerate(cuts):
                if j and len(c):
                    x[:, j] = np.append(c, c[-1] + 1)[np.searchsorted(c, x[:, j])]
            yield _counted([r.tobytes() for r in x], y.tolist(), early.tolist(), n.tolist())

    return run


def _summed(rows: DataFrame) -> DataFrame:
    return save(rows.groupBy("x", "y", "early").agg(F.sum("n").alias("n")), "examples")


def examples(docs: DataFrame, most: int) -> DataFrame:
    """(x, y, early, n): every example of every document, equal ones as one row; beyond ``most`` rows, those that no cut of the trees can tell apart are one."""
    made = _summed(docs.select("text").mapInArrow(_examples, EXAMPLES))
    learnt = made.where("early")
    if made.count() <= most or learnt.isEmpty():
        return made
    exact, made = made, _summed(made.mapInArrow(_snapped(_cuts(learnt)), EXAMPLES))
    discard(exact)
    return made


def _far_sums(rows: DataFrame, cuts: list[np.ndarray]):
    """The sums of ``Rows`` over examples that stay where they are."""

    def sums(model: Trees, tree: Tree, level: int) -> np.ndarray:
        def run(batches):
            total = sum(Rows(x, cuts, y, n).sums(model, tree, level) for x, y, _, n in _chunks(batches))
            if not isinstance(total, int):
                yield pa.RecordBatch.from_arrays([pa.array([total.tobytes()], pa.binary())], names=["sums"])

        parts = rows.mapInArrow(run, "sums binary").toArrow()["sums"].to_pylist()
        return sum(np.frombuffer(part) for part in parts).reshape(2, len(cuts), 2**level, -1)

    return sums


def _far_fit(made: DataFrame, settings: Settings) -> Model:
    """The model of examples that are too many for the driver; equal to the one that it would fit."""
    learnt = made.where("early")
    share = learnt.agg(F.sum(F.col("y") * F.col("n")) / F.sum("n")).first()[0]
    if not share or share == 1:
        return Model(None, {})
    cuts = _cuts(learnt)
    trees = grown(_far_sums(learnt, cuts), cuts, share, settings.rounds)

    def run(batches):
        for x, y, _, n in _chunks(batches):
            p = _graded(trees.probability(x))
            yield pa.RecordBatch.from_arrays([pa.array(p), pa.array(y), pa.array(x[:, 0].astype(np.int32)), pa.array(n)], names=["p", "y", "kind", "n"])

    held = made.where(~F.col("early")).mapInArrow(run, "p double, y double, kind int, n long").groupBy("p", "y", "kind").agg(F.sum("n").alias("n")).toArrow()
    p, y, kind, n = (held[c].to_numpy() for c in ("p", "y", "kind", "n"))
    return Model(trees, _thresholds(p, y, kind, settings.precision, n.astype(float)))


def fit(docs: DataFrame, settings: Settings = Settings()) -> Model:
    made = examples(docs, settings.train_rows)
    if made.count() > settings.train_rows:
        return _far_fit(made, settings)
    rows = made.toArrow()
    if not rows.num_rows:
        return Model(None, {})
    x, y, early, n = _unpacked(rows)
    n = n.astype(float)
    if len(set(y[early])) < 2:
        return Model(None, {})
    trees = boost(x[early], y[early], settings.rounds, weight=n[early])
    return Model(trees, _thresholds(_graded(trees.probability(x[~early])), y[~early], x[~early, 0], settings.precision, n[~early]))


def _graded(p: np.ndarray) -> np.ndarray:
    """Probabilities in steps of 2 to the -20, so that there are only so many different ones."""
    return np.rint(p * 2**20) / 2**20


def _thresholds(p: np.ndarray, y: np.ndarray, kind: np.ndarray, precision: float, n: np.ndarray) -> dict[str, float]:
    """For each kind the probability from which on the held-back examples reach the precision; none: 1.01.

    Of equal calibrated probabilities all go in or none. The threshold is half-way
    between the last probability that goes in and the next one that does not."""
    out = {}
    for k, name in enumerate(KINDS):
        ps, ys, ns = p[kind == k], y[kind == k], n[kind == k]
        values, at = np.unique(-ps, return_inverse=True)
        good, every = np.cumsum(np.bincount(at, ys * ns, len(values))), np.cumsum(np.bincount(at, ns, len(values)))
        enough = np.flatnonzero((good >= precision * every) & (good > 0))
        if not len(enough):
            out[name] = 1.01
            continue
        last = enough[-1]
        out[name] = float(-values[last] - values[last + 1]) / 2 if last + 1 < len(values) else float(-values[last]) / 2
    return out


def added(t: str, base: list[Span], model: Model) -> list[Span]:
    """Chosen proposals, best first, none overlapping another or a base span."""
    if model.trees is None or not t:
        return []
    open_ = [s for s in proposals(t) if not _overlaps(s, base)]
    if not open_:
        return []
    p = model.trees.probability(np.array([describe(t, s) for s in open_]))
    out: list[Span] = []
    for i in sorted(range(len(open_)), key=lambda i: (-p[i], open_[i])):
        if p[i] >= model.thresholds[open_[i][2]] and not _overlaps(open_[i], out):
            out.append(open_[i])
    return out


def _listed(spans: list[Span]) -> str:
    ordered = sorted(spans, key=lambda s: (s[0], KINDS.index(s[2]), s[1]))
    return ",".join(f"{k}:{a}:{b}" for a, b, k in ordered)


def redact(t: str, spans: list[Span]) -> str:
    """Each span, or union of overlapping ones, as one mark named after its first kind."""
    out, at = [], 0
    for a, b, kind in sorted(spans, key=lambda s: (s[0], KINDS.index(s[2]))):
        if a >= at:
            out += [t[at:a], f"[{kind.upper()}]"]
        at = max(at, b)
    return "".join([*out, t[at:]])


def find(docs: DataFrame, model: Model) -> DataFrame:
    """Counts of base spans, a digest of them, all spans, and the redacted text of each row."""
    shipped = Shipped(docs.sparkSession, model)
    names = ["doc_id", *(f"n_{k}" for k in KINDS), "base_sha256", "spans", "redacted"]

    def run(batches):
        for batch in pieces(batches, 1):
            rows = []
            for t in batch.column(1).to_pylist():
                base = base_spans(t)
                every = base + added(t or "", base, shipped.get())
                counts = [sum(s[2] == k for s in base) for k in KINDS]
                rows.append((*counts, hashlib.sha256(_listed(base).encode()).hexdigest(), _listed(every), None if t is None else redact(t, every) if every else t))
            columns = list(zip(*rows)) if rows else [[]] * 7
            kinds = [pa.int64()] * 4 + [pa.string()] * 3
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, k) for c, k in zip(columns, kinds))], names=names)

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, redacted string")


def redacted(docs: DataFrame, model: Model) -> DataFrame:
    """The rows of docs with all spans replaced in text, and n_chars its new length; other columns as they are."""
    shipped, at = Shipped(docs.sparkSession, model), docs.columns.index("text")

    def run(batches):
        for batch in pieces(batches, at):
            out = []
            for t in batch.column(at).to_pylist():
                spans = base_spans(t)
                spans += added(t or "", spans, shipped.get())
                out.append(redact(t, spans) if spans else t)
            yield batch.set_column(at, batch.schema.field(at), pa.array(out, pa.string()))

    rows = docs.mapInArrow(run, docs.schema)
    return rows.withColumn("n_chars", F.char_length("text").cast("long")) if "n_chars" in docs.columns else rows


def op7_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return find(docs, fit(docs)).drop("redacted")
