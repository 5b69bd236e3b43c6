"""Personal data by weak supervision.

One pass over the texts finds the base spans, further candidates that look alike
but miss a base rule, and what six labelers vote on each: pattern, checksum,
gazetteer, context words, boundaries and degenerate digits. The votes and a few
shape features of a span form a short signature. Signatures are counted over the
whole corpus; expectation-maximisation on the counts estimates how reliable
each labeler is, and a logistic span classifier is trained on the resulting soft
labels. Signatures come from a fixed, finite set, so what reaches the driver
does not grow with the corpus.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import id_text, written

KINDS = ("email", "ip", "card", "phone")
#: The forms of the base kinds.
DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++")
LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])++")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
#: Further candidates.
LOOSE_EMAIL = re.compile(r"[A-Za-z0-9._%+-]{1,64} ?[\[(] ?at ?[\])] ?[A-Za-z0-9-]{1,63}(?: ?[\[(] ?dot ?[\])] ?[A-Za-z0-9-]{1,63}|\.[A-Za-z0-9-]{1,63}){1,4}", re.IGNORECASE)
LOOSE_PHONE = re.compile(r"(?<![0-9+])(?:\([0-9]{3}\) ?|[0-9]{3}[-. ])[0-9]{3}[-. ][0-9]{4}(?![0-9])")

TLDS = frozenset("com org net edu gov mil int info biz io co de fr es uk us eu it nl pl ru cn jp br in au ca ch at be se no".split())
CALLING = ("1", "7", "20", "27", "30", "31", "32", "33", "34", "39", "41", "43", "44", "45", "46", "47", "48", "49", "52", "55", "61", "81", "86", "90", "91", "351", "352", "353", "358", "380", "420")
ISSUERS = re.compile(r"4|5[1-5]|2[2-7]|3[47]|6011|65|35|30[0-5]|36|38")
UNROUTED = re.compile(r"(?:0|10|127|255|169\.254|192\.168)\.")
FOR = re.compile(r"\b(?:e-?mail|mail|contact|call|phone|tel|mobile|fax|card|visa|credit|pay|ip|host|address|reach|write)\b", re.IGNORECASE)
AGAINST = re.compile(r"\b(?:version|release|isbn|issn|order|invoice|sha|hash|commit|id|serial|build|ref|page|license)\b", re.IGNORECASE)
LABELERS = 6


def luhn(digits: str) -> bool:
    odd, even = digits[-1::-2], digits[-2::-2]
    return (sum(map(int, odd)) + sum(sum(divmod(2 * int(d), 10)) for d in even)) % 10 == 0


def octets(text: str) -> bool:
    return all(len(p) <= 3 and int(p or 0) <= 255 for p in (q.lstrip("0") for q in text.split(".")))


def emails(text: str) -> Iterator[tuple[int, int]]:
    """Leftmost matches, found from their @ signs: linear however long the words are."""
    free, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > free and text[start - 1] in LOCAL:
            start -= 1
        m = DOMAIN.match(text, at + 1) if start < at else None
        if m:
            yield start, m.end()
            free = m.end()
        at = text.find("@", max(at + 1, free))


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """``(start, kind, end)`` of the base rules, sorted."""
    out = [(a, 0, b) for a, b in emails(text)] if "@" in text else []
    if "+" in text:
        out += [(m.start(), 3, m.end()) for m in PHONE.finditer(text) if 10 <= sum(map(str.isdigit, m.group())) <= 15]
    return sorted(out + digit_spans(text)[0])


def digit_spans(text: str) -> tuple[list[tuple[int, int, int]], list[tuple[int, int, int]]]:
    """Base spans of ip and card, and those that fail the last rule only."""
    held, failed = [], []
    for m in CARD.finditer(text):
        if 14 <= len(d := m.group().replace(" ", "").replace("-", "")) <= 19:
            (held if luhn(d) else failed).append((m.start(), 2, m.end()))
    for m in IP.finditer(text):
        (held if octets(m.group()) else failed).append((m.start(), 1, m.end()))
    return held, failed


def votes(text: str, start: int, kind: int, end: int, strict: bool) -> str:
    """One of ``+-0`` per labeler."""
    span = text[start:end]
    digits = "".join(c for c in span if "0" <= c <= "9")
    if kind == 0:
        check = "+" if 3 <= len(span) <= 254 and ".." not in span else "-"
        gazetteer = "+" if re.split(r"[. )\]]", span)[-1].lower() in TLDS else "-"
    elif kind == 1:
        check, gazetteer = "+" if octets(span) else "-", "-" if UNROUTED.match(span) else "+"
    elif kind == 2:
        check, gazetteer = "+" if luhn(digits) else "-", "+" if ISSUERS.match(digits) else "-"
    else:
        check, gazetteer = "+" if 10 <= len(digits) <= 15 else "-", "+" if span[0] == "+" and digits.startswith(CALLING) else "0"
    before = text[max(0, start - 30) : start]
    context = "+" if FOR.search(before) else "-" if AGAINST.search(before) else "0"
    around = text[start - 1 : start] + text[end : end + 1]
    edge = "-" if any(c.isalnum() or c in "\"'/_=" for c in around) else "+"
    same = "-" if kind and (len(set(digits)) <= 2 or digits in "01234567890123456789") else "0"
    return ("+" if strict else "-") + check + gazetteer + context + edge + same


def signature(text: str, start: int, kind: int, end: int, strict: bool) -> str:
    span = text[start:end]
    gaps = sum(not c.isalnum() for c in span)
    return f"{kind}{votes(text, start, kind, end, strict)}{min(3, (end - start) // 8)}{min(3, gaps // 2)}"


def scan(text: str | None) -> list[tuple[int, int, int, bool, str]]:
    """``(start, kind, end, base, signature)`` of base spans and other candidates that touch none of them."""
    text = text or ""
    found = [(a, 0, b) for a, b in emails(text)] if "@" in text else []
    loose = [(m.start(), 0, m.end()) for m in LOOSE_EMAIL.finditer(text)] if re.search(r"(?i)at ?[\])]", text) else []
    if re.search(r"[0-9][-. 0-9]", text):
        held, failed = digit_spans(text)
        found, loose = found + held, loose + failed + [(m.start(), 3, m.end()) for m in LOOSE_PHONE.finditer(text)]
    if "+" in text:
        found += [(m.start(), 3, m.end()) for m in PHONE.finditer(text) if 10 <= sum(map(str.isdigit, m.group())) <= 15]
    if not found and not loose:
        return []
    found.sort()
    taken, reach = [], -1
    for a, _, b in found:
        if a < reach:
            taken[-1][1] = max(taken[-1][1], b)
        else:
            taken.append([a, b])
        reach = taken[-1][1]
    starts = [a for a, _ in taken]
    out = [(*s, True, signature(text, *s, True)) for s in found]
    last = -1
    for s in sorted(loose):
        k = int(np.searchsorted(starts, s[2])) - 1  # the last taken run that starts before this one ends
        if (k < 0 or taken[k][1] <= s[0]) and s[0] >= last:
            out.append((*s, False, signature(text, *s, False)))
            last = s[2]
    return sorted(out)


def reliabilities(counts: dict[str, float], rounds: int = 50) -> tuple[dict[str, float], np.ndarray]:
    """EM over vote counts: the posterior of each signature, and P(vote | class) per labeler as [class, labeler, vote]."""
    names = sorted(counts)
    if not names:
        return {}, np.full((2, LABELERS, 3), 1 / 3)
    v = np.array([["+-0".index(c) for c in s[1 : 1 + LABELERS]] for s in names])
    n = np.array([counts[s] for s in names], float)
    ballot = (v == 0).sum(1) - (v == 1).sum(1)
    q = 1 / (1 + np.exp(-ballot.astype(float)))
    hot = np.eye(3)[v]  # signature, labeler, vote
    for _ in range(rounds):
        by = np.stack([n * (1 - q), n * q])
        theta = np.einsum("cs,slv->clv", by, hot) + 1
        theta /= theta.sum(2, keepdims=True)
        prior = (by.sum(1) + 1) / (by.sum() + 2)
        log = np.log(prior) + np.einsum("slv,clv->sc", hot, np.log(theta))
        q = 1 / (1 + np.exp(np.clip(log[:, 0] - log[:, 1], -50, 50)))
    return dict(zip(names, q, strict=True)), theta


def features(names: list[str]) -> np.ndarray:
    rows = np.zeros((len(names), 1 + 4 + 3 * LABELERS + 8))
    rows[:, 0] = 1
    for i, s in enumerate(names):
        rows[i, 1 + int(s[0])] = 1
        for k, c in enumerate(s[1 : 1 + LABELERS]):
            rows[i, 5 + 3 * k + "+-0".index(c)] = 1
        rows[i, 5 + 3 * LABELERS + int(s[-2])] = rows[i, 9 + 3 * LABELERS + int(s[-1])] = 1
    return rows


def train(counts: dict[str, float], steps: int = 300) -> dict[str, float]:
    """Probability of each signature by a logistic classifier trained on EM's soft labels (Newton steps on the counts)."""
    soft, _ = reliabilities(counts)
    names = sorted(counts)
    if not names:
        return {}
    x, y, n = features(names), np.array([soft[s] for s in names]), np.array([counts[s] for s in names], float)
    w = np.zeros(x.shape[1])
    for _ in range(min(steps, 30)):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        grad = x.T @ (n * (p - y)) + w
        hess = (x * (n * p * (1 - p))[:, None]).T @ x + np.eye(len(w))
        step = np.linalg.solve(hess, grad)
        w -= step
        if np.abs(step).max() < 1e-9:
            break
    return dict(zip(names, 1 / (1 + np.exp(-np.clip(x @ w, -30, 30))), strict=True))


SPAN = "struct<s:int,k:int,e:int,base:boolean,sig:string>"


def candidates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(doc_id, found)`` per input row, written once."""
    kind = pa.list_(pa.struct([("s", pa.int32()), ("k", pa.int32()), ("e", pa.int32()), ("base", pa.bool_()), ("sig", pa.string())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = [[dict(zip(("s", "k", "e", "base", "sig"), x, strict=True)) for x in scan(t)] for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(found, kind)], names=["doc_id", "found"])

    return written(id_text(docs, id_col, text_col).mapInArrow(run, f"doc_id long, found array<{SPAN}>"))


def accepted(found: DataFrame, threshold: float = 0.5) -> list[str]:
    """Signatures whose candidates the trained classifier takes for personal data."""
    counted = found.select(F.explode("found.sig").alias("sig")).groupBy("sig").count().collect()  # a finite set of signatures
    return sorted(s for s, p in train({r.sig: r["count"] for r in counted}).items() if p >= threshold)


def listed(spans: str):
    names = ", ".join(f"'{k}'" for k in KINDS)
    return F.expr(f"array_join(transform(array_sort(transform({spans}, x -> named_struct('s', x.s, 'k', x.k, 'e', x.e))), x -> concat_ws(':', element_at(array({names}), x.k + 1), x.s, x.e)), ',')")


def chosen(found: DataFrame, threshold: float = 0.5) -> DataFrame:
    """Adds ``kept``: base spans, and candidates of accepted signatures."""
    good = accepted(found, threshold)
    test = "x.base OR array_contains(array(" + ", ".join(f"'{s}'" for s in good) + "), x.sig)" if good else "x.base"
    return found.withColumn("kept", F.expr(f"filter(found, x -> {test})"))


def personal_data(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_email, n_ip, n_card, n_phone, n_added, base_sha256, spans``, one row per input row.

    The four counts are of base spans. Offsets are code points, ends exclusive.
    Null and empty texts have no spans; null ids stay null; repeated rows each
    return a row; an empty table returns none.
    """
    kept = chosen(candidates(docs, id_col, text_col))
    return kept.select(
        "doc_id",
        *[F.expr(f"CAST(size(filter(found, x -> x.base AND x.k = {i})) AS bigint)").alias(f"n_{k}") for i, k in enumerate(KINDS)],
        F.expr("CAST(size(filter(kept, x -> NOT x.base)) AS bigint)").alias("n_added"),
        F.sha2(listed("filter(found, x -> x.base)"), 256).alias("base_sha256"),
        listed("kept").alias("spans"),
    )


def redact(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """``docs`` with every span of the text replaced by its kind in angle brackets; null texts stay null.

    Reads the documents twice: once to count signatures, once to rewrite.
    """
    good = frozenset(accepted(candidates(docs.select(F.lit(None).cast("long").alias("_i"), F.col(text_col).alias("_t")), "_i", "_t")))

    @F.pandas_udf("string")
    def rewrite(texts):
        def one(text):
            if text is None:
                return None
            out, at = [], 0
            for a, k, b, base, sig in scan(text):
                if (base or sig in good) and a >= at:
                    out += [text[at:a], f"<{KINDS[k].upper()}>"]
                    at = b
                elif (base or sig in good) and b > at:  # overlaps the span before
                    at = b
            return "".join(out) + text[at:]

        return texts.map(one)

    return docs.withColumn(text_col, rewrite(F.col(text_col)))
