"""Personal data: fixed patterns and information-theoretic sanitisation.

Matches of the patterns are the protected entities. Over the whole corpus, in how
many documents a term stands near entities of a kind is set against how many
documents have it at all: that share is the probability with which the term
discloses an entity, and the logarithm of the share over the base rate is its
pointwise mutual information. Support is counted in different texts, so neither a
text that repeats itself nor its copies make a term of their own. A term above
all thresholds is generalised wherever it stands, in documents without an entity
as well. One rule parts texts into terms, near entities and elsewhere.
"""

from __future__ import annotations

import hashlib
import re
from bisect import bisect_left, bisect_right
from collections import Counter

import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .base import map_frames, map_texts, stored, texts_of, with_column

KINDS = ("email", "ip", "card", "phone")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_CHAIN = re.compile(r"[0-9]+(?:\.[0-9]+)*")
_CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_DIGIT = re.compile(r"[0-9]")
_TERM = re.compile(r"[^\W\d_]{3,}")


def luhn(digits: str) -> bool:
    total = 0
    for k, ch in enumerate(reversed(digits)):
        d = int(ch) * (1 + k % 2)
        total += d - 9 if d > 9 else d
    return total % 10 == 0


def emails(text: str) -> list[tuple[int, int]]:
    """Leftmost matches of local part, at sign and dotted domain, found from the at signs in linear time."""
    out, end, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > end and text[start - 1] in _LOCAL:
            start -= 1
        m = _DOMAIN.match(text, at + 1) if start < at else None
        if m:
            end = m.end()
            out.append((start, end))
        at = text.find("@", max(at + 1, end))
    return out


def ips(text: str) -> list[tuple[int, int]]:
    """Each four dotted numbers in a row, from whole chains of them, in linear time; parts of at most 255."""
    out = []
    for m in _CHAIN.finditer(text) if "." in text else ():
        parts, at = m.group().split("."), m.start()
        for k in range(0, len(parts) - 3, 4):
            four = parts[k : k + 4]
            end = at + sum(map(len, four)) + 3
            if all(len(v := p.lstrip("0")) < 4 and int(v or 0) <= 255 for p in four):
                out.append((at, end))
            at = end + 1
    return out


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """(kind, start, end) by kind as listed, then start; code points, end exclusive."""
    out = [("email", a, b) for a, b in emails(text)] if "@" in text else []
    if _DIGIT.search(text):
        out += [("ip", a, b) for a, b in ips(text)]
        for m in _CARD.finditer(text):
            if m.end() - m.start() >= 16:
                digits = "".join(_DIGIT.findall(m.group()))
                if 16 <= len(digits) <= 19 and luhn(digits):
                    out.append(("card", *m.span()))
        if "+" in text:
            out += [("phone", *m.span()) for m in _PHONE.finditer(text) if 8 <= len(_DIGIT.findall(m.group())) <= 15]
    return out


def joined(spans) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


def nearby(text: str, spans: list[tuple[str, int, int]], reach: int) -> set[tuple[str, str]]:
    """(kind, term) of the `reach` terms on either side of each span, however far they are; terms inside spans are left out."""
    taken = sorted((a, b) for _, a, b in spans)
    free, at, reached = [], 0, 0
    for m in _TERM.finditer(text):
        while at < len(taken) and taken[at][0] < m.end():
            reached = max(reached, taken[at][1])
            at += 1
        if reached <= m.start():
            free.append(m.span())
    ends = [e for _, e in free]
    starts = [s for s, _ in free]
    out = set()
    for kind, a, b in spans:
        left, right = bisect_right(ends, a), bisect_left(starts, b)
        out.update((kind, text[s:e].lower()) for s, e in (*free[max(0, left - reach) : left], *free[right : right + reach]))
    return out


def entities(docs: DataFrame, reach: int) -> DataFrame:
    """kind, term, text_key: a row for each kind of entity and each term near one, of every document that has some."""

    def run(frames):
        for pdf in frames:
            rows = []
            for t in texts_of(pdf):
                if spans := base_spans(t):
                    key = xxhash.xxh3_64_intdigest(t.encode("utf-8", "surrogatepass")) - (1 << 63)
                    rows += [(kind, term, key) for kind, term in sorted(nearby(t, spans, reach))]
            yield pd.DataFrame(rows, columns=["kind", "term", "text_key"])

    return map_frames(docs.select("text"), run, "kind string, term string, text_key long")


def said(texts: str) -> set[str]:
    return {w.lower() for w in set(_TERM.findall(texts))}


def incidences(docs: DataFrame, terms: frozenset[str] | None) -> DataFrame:
    """term, n: documents that have each of the terms (None: every term), in sums of one task; a null term has all terms' sum."""

    def run(frames):
        held: Counter[str] = Counter()
        total = 0
        for pdf in frames:
            for t in texts_of(pdf):
                own = said(t)
                total += len(own)
                held.update(own if terms is None else own & terms)
            if len(held) > 200_000:
                yield pd.DataFrame({"term": list(held), "n": list(held.values())})
                held.clear()
        yield pd.DataFrame({"term": [*held, None], "n": [*held.values(), total]})

    return map_frames(docs.select("text"), run, "term string, n long")


def term_spans(text: str, base: list[tuple[str, int, int]], terms) -> list[tuple[str, int, int]]:
    """All occurrences of the terms outside the base matches, by start."""
    if not terms or not any(w.lower() in terms for w in set(_TERM.findall(text))):
        return []
    taken, at, out = sorted((a, b) for _, a, b in base), 0, []
    reached = 0  # the furthest end of the base matches that start before the term does
    for m in _TERM.finditer(text):
        a, b = m.span()
        while at < len(taken) and taken[at][0] < b:
            reached = max(reached, taken[at][1])
            at += 1
        if reached <= a and m.group().lower() in terms:
            out.append(("term", a, b))
    return out


#: Terms that are sent to every task are at most so many, and of so many bytes in all.
BROADCAST_TERMS, BROADCAST_BYTES = 20_000, 4 << 20


def bounded(terms: DataFrame, most: int) -> frozenset[str] | None:
    """The terms, if they are few and short enough to go to every task."""
    n, size = terms.agg(F.count("*"), F.sum(F.octet_length("term"))).first()
    return frozenset(r["term"] for r in terms.collect()) if n <= most and (size or 0) <= BROADCAST_BYTES else None


def disclosure(docs: DataFrame, near: DataFrame, support: int = 5, share: float = 0.5, bits: float = 3.0, most: int = BROADCAST_TERMS) -> DataFrame:
    """kind, term, texts, near, occurs, p_disclose, pmi of the terms above the thresholds.

    texts counts the different texts in which the term stands near the kind, near
    and occurs the documents with it near the kind and anywhere. All documents are
    counted, in sums of each task before anything is sent.
    """
    per = near.groupBy("kind", "term").agg(F.countDistinct("text_key").alias("texts"), F.count("*").alias("near"))
    per = stored(per, "near")
    candidates = stored(per.filter(F.col("texts") >= support), "candidates")
    counts = stored(incidences(docs, bounded(candidates.select("term").distinct(), most)).groupBy("term").agg(F.sum("n").alias("occurs")), "incidences")
    total = counts.filter("term is null").select(F.col("occurs").alias("total"))  # one row
    base = per.groupBy("kind").agg(F.sum("near").alias("near_all"))  # a row for each kind
    scored = candidates.join(counts, "term").join(F.broadcast(base), "kind").crossJoin(F.broadcast(total))
    scored = scored.withColumn("p_disclose", F.col("near") / F.col("occurs")).withColumn("pmi", F.log2(F.col("p_disclose") * F.col("total") / F.col("near_all")))
    return scored.filter((F.col("p_disclose") >= share) & (F.col("pmi") >= bits)).select("kind", "term", "texts", "near", "occurs", "p_disclose", "pmi")


def with_terms(docs: DataFrame, flagged: DataFrame, most: int = BROADCAST_TERMS) -> tuple[DataFrame, frozenset[str]]:
    """docs with __terms, the flagged terms of each text, and the ones that hold for all rows; one of both is empty.

    Beyond the bounds on terms the distinct terms of each text are joined with the
    flagged ones, by the text's digest, as ids may be missing or repeated.
    """
    terms = bounded(flagged, most)
    if terms is not None:
        return docs.withColumn("__terms", F.lit(None).cast("array<string>")), terms

    def run(frames):
        for pdf in frames:
            rows = [(k, w) for k, t in zip(pdf["__key"].tolist(), texts_of(pdf)) for w in said(t)]
            yield pd.DataFrame(rows, columns=["__key", "term"])

    keyed = docs.withColumn("__key", F.sha2(F.col("text").cast("binary"), 256))
    own = map_frames(keyed.filter("text is not null").select("__key", "text"), run, "__key string, term string").join(flagged, "term", "left_semi")
    own = stored(own.groupBy("__key").agg(F.collect_set("term").alias("__terms")), "terms")
    return keyed.join(own, "__key", "left").drop("__key"), frozenset()


def flagged_terms(docs: DataFrame, reach: int, support: int, share: float, bits: float, most: int) -> DataFrame:
    near = stored(entities(docs, reach), "entities")
    return stored(disclosure(docs, near, support, share, bits, most).select("term").distinct(), "flagged")


def personal_data(docs: DataFrame, reach: int = 6, support: int = 5, share: float = 0.5, bits: float = 3.0, most: int = BROADCAST_TERMS) -> DataFrame:
    """One row per document: doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans, n_term.

    spans holds the base matches by kind, then all occurrences of disclosing terms
    (kind term), each by start. A null text counts as empty: no spans, an empty
    string, the digest of an empty string. Repeated rows are counted each and get
    the same spans.
    """
    src, everywhere = with_terms(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), flagged_terms(docs, reach, support, share, bits, most), most)

    def run(frames):
        for pdf in frames:
            rows = []
            for t, own in zip(texts_of(pdf), pdf["__terms"].tolist()):
                base = base_spans(t)
                terms = term_spans(t, base, everywhere if own is None else frozenset(own))
                text = joined(base)
                rows.append((*(sum(x[0] == k for x in base) for k in KINDS), hashlib.sha256(text.encode()).hexdigest(), joined([*base, *terms]), len(terms)))
            out = pd.DataFrame(rows, columns=[*(f"n_{k}" for k in KINDS), "base_sha256", "spans", "n_term"])
            out.insert(0, "doc_id", pdf["doc_id"].to_numpy())
            yield out

    return map_frames(src, run, f"doc_id long, {', '.join(f'n_{k} long' for k in KINDS)}, base_sha256 string, spans string, n_term long")


def replace_spans(text: str, spans: str, names: dict[str, str] | None = None) -> str:
    """The text with every span generalised to its kind; overlapping spans become the first one's."""
    parts = sorted((int(a), -int(b), k) for k, a, b in (s.split(":") for s in spans.split(",") if s))
    out, at = [], 0
    for a, b, k in parts:
        if a < at:
            if -b > at:
                at = -b
            continue
        out += [text[at:a], (names or {}).get(k, f"[{k.upper()}]")]
        at = -b
    return "".join([*out, text[at:]])


def sanitise(docs: DataFrame, reach: int = 6, support: int = 5, share: float = 0.5, bits: float = 3.0, most: int = BROADCAST_TERMS) -> DataFrame:
    """Documents with personal data and disclosing terms generalised in text; n_chars follows; all their columns.

    Texts are changed in the pass that finds the spans, whatever their doc_id.
    """
    src, everywhere = with_terms(docs, flagged_terms(docs, reach, support, share, bits, most), most)

    def run(batches):
        for batch in batches:
            new = []
            for t, own in zip(batch.column("text").to_pylist(), batch.column("__terms").to_pylist()):
                base = base_spans(t) if t else []
                found = [*base, *term_spans(t, base, everywhere if own is None else frozenset(own))] if t else []
                new.append(replace_spans(t, joined(found)) if found else None)
            texts = pa.array(new, batch.schema.field("text").type)
            if texts.null_count < len(texts):
                at = batch.schema.get_field_index("n_chars")
                if at >= 0:
                    batch = with_column(batch, "n_chars", pc.coalesce(pc.utf8_length(texts).cast(batch.schema.field(at).type), batch.column(at)))
                batch = with_column(batch, "text", pc.coalesce(texts, batch.column("text")))
            yield batch

    return map_texts(src, run, [*docs.columns, "__terms"]).select(*docs.columns)
