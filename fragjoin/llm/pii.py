"""Personal data by weak supervision.

Strict patterns give base spans, which always stay. Looser patterns give further candidates.
Every candidate, base or not, gets votes (-1, 0, 1) of five labelers: pattern, check digit or range,
gazetteer, context words, surroundings. Candidates with equal kind, votes and shape are one
case; the table of cases with their counts is bounded by the labelers and shapes, whatever the
corpus, and comes from all documents. On it, expectation-maximisation estimates each labeler's reliability (base cases are held
true) and a logistic span classifier learns its posteriors from the cases' features. Candidates of
cases that it accepts become spans where they meet no base span.

The texts are read once: a narrow table keeps spans and cases, the decision runs on that.
Patterns start only where a match can (digit runs, '+', '@'), so long runs cost linear time.

Defined results: null text is the empty text, without spans; repeated rows are searched each; empty tables give
empty results; positions are code points, ends exclusive; other columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fragjoin.llm.common import cut, ship, table

KINDS = ("email", "ip", "card", "phone")
ACCEPT = 0.9
LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
HOST = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)+")
# A number's match begins at its digit run's first digit; possessive runs give nothing back.
IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
CARD = re.compile(r"[0-9](?:[ -]?[0-9])+")
PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
# Looser forms.
SPELT = re.compile(r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]{1,64} ?[\[({<]at[\])}>] ?[A-Za-z0-9-]{1,63}(?: ?(?:[\[({<]dot[\])}>]|\.) ?[A-Za-z0-9-]{1,63}){1,6}", re.I)
BARE_HOST = re.compile(r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]{1,64}@[A-Za-z0-9-]{1,63}(?![A-Za-z0-9.-])")
HEX_IP = re.compile(r"(?<![0-9A-Za-z:])(?:[0-9A-Fa-f]{1,4}:){7}[0-9A-Fa-f]{1,4}(?![0-9A-Za-z:])")
DOTTED_CARD = re.compile(r"(?<![0-9._/])[0-9]{4}(?:[._/][0-9]{4}){3}(?![0-9._/])")
LOCAL_PHONE = re.compile(r"(?<![0-9A-Za-z.+(-])(?:\([0-9]{3}\) ?|[0-9]{3}[ .-])[0-9]{3}[ .-][0-9]{4}(?![0-9A-Za-z-])")
DIGIT = re.compile(r"[0-9]")
# Gazetteers (fixed values).
ENDINGS = frozenset("com org net edu gov mil int info biz io co uk de fr es eu us ca au it nl ch at be se no dk fi pl pt ru cn jp kr in br mx".split())
CUES = {
    "email": frozenset("email e-mail mail contact write address reach".split()),
    "ip": frozenset("ip ipv4 ipv6 host server address ping".split()),
    "card": frozenset("card visa mastercard amex credit debit payment pay account".split()),
    "phone": frozenset("phone call tel telephone mobile cell fax text dial whatsapp".split()),
}
AGAINST = frozenset("version page isbn chapter section figure table no number id order item".split())


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = int(c) * (1 + i % 2)
        total += d - 9 * (d > 9)
    return total % 10 == 0


def only_digits(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def emails(text: str) -> Iterator[tuple[int, int]]:
    """Leftmost non-overlapping addresses: the part before each '@' reaches back to its run's start or the last match."""
    end = at = 0
    while (at := text.find("@", at)) >= 0:
        start = at
        while start > end and text[start - 1] in LOCAL:
            start -= 1
        m = HOST.match(text, at + 1) if start < at else None
        at += 1
        if m:
            end = m.end()
            yield start, end


def _byte(part: str) -> bool:
    """Whether digits name at most 255, however many zeros lead."""
    bare = part.lstrip("0")
    return len(bare) <= 3 and int(bare or 0) <= 255


def base_spans(text: str) -> dict[str, list[tuple[int, int]]]:
    found: dict[str, list[tuple[int, int]]] = {k: [] for k in KINDS}
    if "@" in text:
        found["email"] = list(emails(text))
    if DIGIT.search(text):
        found["ip"] = [m.span() for m in IP.finditer(text) if all(_byte(p) for p in m[0].split("."))]
        found["card"] = [m.span() for m in CARD.finditer(text) if 16 <= len(d := only_digits(m[0])) <= 19 and luhn(d)]
        if "+" in text:
            found["phone"] = [m.span() for m in PHONE.finditer(text) if 8 <= len(only_digits(m[0])) <= 15]
    return found


def loose_spans(text: str, base: dict[str, list[tuple[int, int]]]) -> list[tuple[str, int, int]]:
    """Further candidates, leftmost first, that meet no base span and no earlier candidate."""
    found: list[tuple[int, int, str]] = []
    if "@" in text:
        found += [(*m.span(), "email") for m in BARE_HOST.finditer(text)]
    if SPELT_HINT.search(text):
        found += [(*m.span(), "email") for m in SPELT.finditer(text)]
    if DIGIT.search(text):
        found += [(*m.span(), "ip") for m in HEX_IP.finditer(text)] if text.count(":") >= 7 else []
        found += [(*m.span(), "card") for m in DOTTED_CARD.finditer(text)]
        found += [(*m.span(), "card") for m in CARD.finditer(text) if 13 <= len(d := only_digits(m[0])) <= 15 and luhn(d)]
        found += [(*m.span(), "phone") for m in LOCAL_PHONE.finditer(text)]
    if not found:
        return []
    taken = sorted(s for spans in base.values() for s in spans)
    out, end, i = [], 0, 0
    for a, b, kind in sorted(found):
        while i < len(taken) and taken[i][1] <= a:
            i += 1
        if a >= end and not any(x < b and a < y for x, y in taken[i : i + 8]):
            out.append((kind, a, b))
            end = b
    return out


SPELT_HINT = re.compile(r"[\[({<]at[\])}>]", re.I)
WORDS = re.compile(r"[A-Za-z0-9-]+")


def case_of(text: str, kind: str, a: int, b: int, base: bool) -> str:
    """Kind, base flag, five votes and the shape of a candidate, as one short string."""
    span = text[a:b]
    digits = only_digits(span)
    before = [w.lower() for w in WORDS.findall(text[max(0, a - 48) : a])]
    pattern = 1 if base else (1 if kind == "ip" or (kind == "email" and SPELT_HINT.search(span)) else 0)
    if kind == "card":
        check = 1 if luhn(digits) and 13 <= len(digits) <= 19 else -1
    elif kind == "phone":
        check = 1 if len(set(digits)) > 2 and len(digits) >= 10 else -1
    elif kind == "ip":
        check = 1 if len(set(re.split("[.:]", span))) > 1 else -1
    else:
        check = 1 if "." in span or "dot" in span.lower() else -1
    if kind == "email":
        listed = 1 if re.split(r"[^A-Za-z]+", span.rstrip(")]}>"))[-1].lower() in ENDINGS else -1
    elif kind == "card":
        listed = 1 if digits[:1] in "3456" else -1
    elif kind == "phone":
        listed = -1 if digits[:1] in "01" and not base else 0
    else:
        listed = 0
    context = 1 if CUES[kind].intersection(before) else -1 if AGAINST.intersection(before[-2:]) else 0
    left, right = text[a - 1 : a], text[b : b + 1]
    around = -1 if left.isalnum() or right.isalnum() or left in "#$=/" and left else 0
    shape = f"{min(len(span) // 6, 5)}{min(4, 5 * len(digits) // max(1, len(span)))}"
    return f"{kind}|{int(base)}|{pattern},{check},{listed},{context},{around}|{shape}"


def votes_of(case: str) -> tuple[str, bool, list[int], str]:
    kind, base, votes, shape = case.split("|")
    return kind, base == "1", [int(v) for v in votes.split(",")], shape


def estimate(cases: dict[str, int], rounds: int = 50) -> dict[str, float]:
    """Expectation-maximisation over cases: posterior of each case being personal data, a model for each kind."""
    out: dict[str, float] = {}
    for kind in KINDS:
        own = sorted(c for c in cases if c.startswith(kind + "|"))
        if not own:
            continue
        parsed = [votes_of(c) for c in own]
        votes = np.array([v for _, _, v, _ in parsed]) + 1
        held = np.array([b for _, b, _, _ in parsed])
        n = np.array([cases[c] for c in own], dtype=float)
        post = np.where(held, 1.0, np.clip(0.5 + 0.2 * (votes - 1).sum(1), 0.05, 0.95))
        for _ in range(rounds):
            prior = ((n * post).sum() + 1) / (n.sum() + 2)
            up, down = np.log(prior) * np.ones(len(own)), np.log1p(-prior) * np.ones(len(own))
            for j in range(votes.shape[1]):
                for y, log in ((post, up), (1 - post, down)):
                    seen = np.bincount(votes[:, j], weights=n * y, minlength=3) + 1.0
                    log += np.log(seen / seen.sum())[votes[:, j]]
            new = np.where(held, 1.0, 1 / (1 + np.exp(np.clip(down - up, -35, 35))))
            if np.abs(new - post).max() < 1e-9:
                break
            post = new
        out |= dict(zip(own, post.tolist(), strict=True))
    return out


def features(case: str) -> list[float]:
    kind, _, votes, shape = votes_of(case)
    row = [1.0, *[float(kind == k) for k in KINDS]]
    for v in votes:
        row += [float(v == 1), float(v == -1)]
    return row + [int(shape[0]) / 5, int(shape[1]) / 4]


def classify(cases: dict[str, int], soft: dict[str, float]) -> dict[str, float]:
    """The span classifier: weighted logistic regression on soft labels, then its score of each case."""
    own = sorted(cases)
    if not own:
        return {}
    x = np.array([features(c) for c in own])
    y = np.array([soft[c] for c in own])
    n = np.array([cases[c] for c in own], dtype=float)
    n = n / n.sum() * max(1.0, min(n.sum(), 1e6))
    w = np.zeros(x.shape[1])
    for _ in range(100):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -35, 35)))
        hess = x.T @ (x * (n * p * (1 - p))[:, None]) + 0.1 * np.eye(len(w))
        step = np.linalg.solve(hess, x.T @ (n * (y - p)) - 0.1 * w)
        size = np.abs(step).max()
        w = w + step * min(1.0, 4.0 / max(size, 1e-12))
        if size < 1e-9:
            break
    return dict(zip(own, (1 / (1 + np.exp(-np.clip(x @ w, -35, 35)))).tolist(), strict=True))


FOUND = "doc_id long, n array<long>, base string, kinds array<string>, starts array<long>, ends array<long>, cases array<string>"


def joined(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in sorted(spans, key=lambda s: (KINDS.index(s[0]), s[1], s[2])))


def find(docs: DataFrame, text: str = "text", id_col: str = "doc_id") -> DataFrame:
    """(doc_id, n_<kind>.., base, spans): base and all spans as ``kind:start:end`` lists."""
    ship(docs.sparkSession)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            cols: list[list] = [[] for _ in range(6)]
            for x in b.column(1):
                t = x.as_py() or ""
                base = base_spans(t)
                loose = loose_spans(t, base)
                cols[0].append([len(base[k]) for k in KINDS])
                cols[1].append(joined([(k, a, z) for k in KINDS for a, z in base[k]]))
                every = [(k, a, z, True) for k in KINDS for a, z in base[k]] + [(*s, False) for s in loose]
                cols[2].append([s[0] for s in every])
                cols[3].append([s[1] for s in every])
                cols[4].append([s[2] for s in every])
                cols[5].append([case_of(t, *s) for s in every])
            longs, strings = pa.list_(pa.int64()), pa.list_(pa.string())
            kinds = [longs, pa.string(), strings, longs, longs, strings]
            yield pa.RecordBatch.from_arrays([b.column(0), *[pa.array(c, k) for c, k in zip(cols, kinds, strict=True)]], names=["doc_id", "n", "base", "kinds", "starts", "ends", "cases"])

    narrow = cut(docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text")).mapInArrow(work, FOUND), "pii-spans")
    counted = narrow.select(F.explode("cases").alias("c")).groupBy("c").agg(F.count("*").alias("n")).collect()  # bounded: see the docstring
    cases = {r["c"]: r["n"] for r in counted}
    accepted = [c for c, p in classify(cases, estimate(cases)).items() if p >= ACCEPT and not votes_of(c)[1]]
    order = F.create_map(*[v for i, k in enumerate(KINDS) for v in (F.lit(k), F.lit(i))])
    zipped = F.arrays_zip("kinds", "starts", "ends", "cases")
    good = F.filter(zipped, lambda s: s["cases"].contains("|1|") | s["cases"].isin(accepted))
    ranked = F.array_sort(F.transform(good, lambda s: F.struct(order[s["kinds"]].alias("o"), s["starts"].alias("a"), s["ends"].alias("z"), s["kinds"].alias("k"))))
    spans = F.array_join(F.transform(ranked, lambda s: F.concat_ws(":", s["k"], s["a"], s["z"])), ",")
    return narrow.select("doc_id", *[F.element_at("n", i + 1).alias(f"n_{k}") for i, k in enumerate(KINDS)], "base", spans.alias("spans"))


def op9_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find(table(spark, sf_dir, "documents"))
    return found.select("doc_id", "n_email", "n_ip", "n_card", "n_phone", F.sha2("base", 256).alias("base_sha256"), "spans")
