"""Personal data, and the terms beside it that give it away.

E-mail addresses, IP addresses, card and phone numbers are found by patterns; each distinct
value is a protected entity. A term reveals an entity as far as the corpus shows them together:
with document counts, the pointwise mutual information of the term and the entity is
compared with the entity's own information content, and a term that has more than a
share of it discloses the entity. Such terms of a document that holds the entity are spans of kind ``term``; a
sanitised text has them generalised (numbers, names) or removed.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from condchain.llm.common import ALNUM, LOWER, Kept, Powers, Rolling, small_batches, text_slices, words_of

KINDS = ("email", "ip", "card", "phone", "term")
LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
DOMAIN = re.compile(r"[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
# A match can only begin where a run of digits does, so looking back makes long runs cheap.
IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
DIGIT = re.compile(r"[0-9]")
TERM = re.compile(r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+")


def luhn(digits: str) -> bool:
    total = 0
    for k, d in enumerate(reversed(digits)):
        n = int(d) * (1 + k % 2)
        total += n - 9 if n > 9 else n
    return total % 10 == 0


def emails(text: str):
    """Spans of addresses. The part before @ is looked up backwards from each @, so a text of any length takes linear time."""
    end, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > end and text[start - 1] in LOCAL:
            start -= 1
        found = DOMAIN.match(text, at + 1) if start < at else None
        if found:
            end = found.end()
            yield start, end
        at = text.find("@", max(at + 1, end))


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind's number, end) of all personal data that a pattern finds, sorted; code points."""
    spans = [(a, 0, b) for a, b in emails(text)] if "@" in text else []
    if DIGIT.search(text):
        spans += [(m.start(), 1, m.end()) for m in IP.finditer(text) if all(len(p) <= 400 and int(p) <= 255 for p in m[0].split("."))]
        for m in CARD.finditer(text):
            digits = m[0].replace(" ", "").replace("-", "")
            if 14 <= len(digits) <= 19 and luhn(digits):
                spans.append((m.start(), 2, m.end()))
        if "+" in text:
            spans += [(m.start(), 3, m.end()) for m in PHONE.finditer(text) if 10 <= len(re.sub(r"[^0-9]", "", m[0])) <= 15]
    return sorted(spans)


def _value(kind: int, text: str) -> str:
    return f"{kind}:{text.lower()}" if kind < 2 else f"{kind}:" + re.sub(r"[^0-9]", "", text)


def _term_hashes(data: np.ndarray, offsets: np.ndarray, powers: Powers):
    data = LOWER[data]
    starts, ends, rows = words_of(data, offsets, ALNUM)
    return Rolling(data, powers)(starts, ends), rows


def _find():
    word = pa.struct([("term", pa.int64()), ("start", pa.int64()), ("end", pa.int64())])
    span = pa.struct([("start", pa.int64()), ("kind", pa.int64()), ("end", pa.int64())])
    schema = pa.schema([("doc_id", pa.int64()), ("part", pa.int32()), ("row", pa.int64()), ("spans", pa.list_(span)), ("entities", pa.list_(pa.int64())), ("words", pa.list_(word))])

    def beside(text, spans, powers):
        """The words of a text that aren't part of a span."""
        raw = np.frombuffer(text.encode(), np.uint8)
        hashes, _ = _term_hashes(raw, np.array([0, len(raw)]), powers)
        starts, ends = (np.array(x) for x in zip(*(m.span() for m in TERM.finditer(text))))
        inside = np.zeros(len(starts), bool)
        for a, _, b in spans:
            inside[np.searchsorted(ends, a, side="right"):np.searchsorted(starts, b)] = True
        k = np.flatnonzero(~inside & (ends - starts > 2))
        return pa.StructArray.from_arrays([pa.array(x[k].astype(np.int64)) for x in (hashes, starts, ends)], fields=list(word))

    def run(batches):
        powers, part, row = Powers(), TaskContext.get().partitionId(), 0
        for batch in batches:
            spans, entities, words, upto = [], [], [pa.array([], word)], [0]
            for text in batch.column(1):
                text = text.as_py() or ""
                found = base_spans(text)
                spans.append([{"start": a, "kind": k, "end": b} for a, k, b in found])
                entities.append(sorted({hash_text(_value(k, text[a:b]), powers) for a, k, b in found}))
                if found:
                    words.append(beside(text, found, powers))
                upto.append(upto[-1] + (len(words[-1]) if found else 0))
            n = batch.num_rows
            lists = pa.ListArray.from_arrays(pa.array(upto, pa.int32()), pa.concat_arrays(words))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([part] * n, pa.int32()), pa.array(range(row, row + n), pa.int64()), pa.array(spans, pa.list_(span)), pa.array(entities, pa.list_(pa.int64())), lists], schema=schema)
            row += n

    return run


def hash_text(text: str, powers: Powers) -> int:
    raw = np.frombuffer(text.encode(), np.uint8)
    return int(Rolling(raw, powers)(np.array([0]), np.array([len(raw)]))[0].astype(np.int64))


def _document_counts(batches):
    """(term, n): in how many texts each term is, summed over a task as far as memory is bounded."""
    powers, terms, counts, size = Powers(), [], [], 0

    def summed():
        t, n = np.concatenate(terms), np.concatenate(counts)
        u, at = np.unique(t, return_inverse=True)
        return u, np.bincount(at, weights=n, minlength=len(u)).astype(np.int64)

    def out(u, n):
        for k in range(0, len(u), 100_000):
            yield pa.RecordBatch.from_pydict({"term": u[k:k + 100_000].view(np.int64), "df": n[k:k + 100_000]})

    for batch in batches:
        for _, data, offsets in text_slices(batch.column(1)):
            hashes, rows = _term_hashes(data, offsets, powers)
            each = [np.unique(hashes[a:b]) for a, b in zip(rows[:-1], rows[1:])]
            u, n = np.unique(np.concatenate(each), return_counts=True)
            terms.append(u)
            counts.append(n)
            size += len(u)
            if size > 2_000_000:
                u, n = summed()
                terms, counts, size = [u], [n], len(u)
                if size > 1_000_000:
                    yield from out(u, n)
                    terms, counts, size = [], [], 0
    if terms:
        yield from out(*summed())


def find_personal_data(docs: DataFrame, share: float = 0.9, support: int = 2, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per document: doc_id and spans, an array of structs (start, kind, end), sorted by start and kind.

    Kinds are numbered as in KINDS; offsets are code points, ends exclusive. A term in a document
    with an entity, of three characters at least, is a span if its mutual information with that entity is
    ``share`` of the entity's information content or more and ``support`` documents
    have both, anywhere; all counts are over all documents. Null texts are empty; rows that share
    a doc_id have a row each and count each.
    """
    small_batches(docs.sparkSession, 1 << 20)  # words of whole texts come back
    plain = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))
    found = Kept(plain.mapInArrow(_find(), "doc_id long, part int, row long, spans array<struct<start:long,kind:long,end:long>>, entities array<long>, words array<struct<term:long,start:long,end:long>>")).df
    total = found.count()
    holds = found.select("part", "row", F.explode("entities").alias("entity"))
    # An entity and a term are together in no more documents than the entity is, which leaves few entities.
    entities = holds.groupBy("entity").agg(F.count("*").alias("de")).where(F.col("de") >= support)
    holds = holds.join(entities, "entity").select("part", "row", "entity")
    inside = found.join(holds.select("part", "row").distinct(), ["part", "row"], "left_semi").select("part", "row", F.inline("words"))
    both = inside.select("part", "row", "term").distinct().join(holds, ["part", "row"]).groupBy("entity", "term").agg(F.count("*").alias("n")).where(F.col("n") >= support)
    terms = plain.mapInArrow(_document_counts, "term long, df long").groupBy("term").agg(F.sum("df").alias("dt"))
    information = F.log2(F.lit(float(total)) / F.col("de"))
    mutual = F.log2(F.col("n") * F.lit(float(total)) / (F.col("de") * F.col("dt")))
    disclosing = Kept(both.join(entities, "entity").join(terms, "term").where((information > 0) & (mutual >= F.lit(share) * information)).select("entity", "term")).df
    told = holds.join(disclosing, "entity").select("part", "row", "term").distinct()
    more = inside.join(told, ["part", "row", "term"]).groupBy("part", "row").agg(F.collect_set(F.struct("start", F.lit(KINDS.index("term")).cast("long").alias("kind"), "end")).alias("terms"))
    spans = F.when(F.col("terms").isNull(), F.col("spans")).otherwise(F.array_sort(F.concat("spans", "terms")))
    return found.select("doc_id", "part", "row", "spans").join(more, ["part", "row"], "left").select("doc_id", spans.alias("spans"))


def described(spans):
    """kind:start:end of each span, comma-joined."""
    kinds = F.array(*map(F.lit, KINDS))
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.element_at(kinds, s["kind"].cast("int") + 1), s["start"].cast("string"), s["end"].cast("string"))), ",")


def sanitise(docs: DataFrame, spans: DataFrame) -> DataFrame:
    """The documents with the spans found (by doc_id) replaced: personal data by its kind in brackets,
    terms generalised to [NUMBER] or [NAME] or else removed. Overlapping spans are replaced as one, by the first kind.

    A null doc_id has no spans here, and rows that share a doc_id must have the same text.
    """
    one = spans.dropDuplicates(["doc_id"]).where(F.size("spans") > 0).withColumnRenamed("spans", "_condchain_spans")
    joined = docs.join(one, "doc_id", "left").select(*docs.columns, "_condchain_spans")
    at, names = docs.columns.index("text"), docs.columns

    def replaced(text, spans):
        parts, last = [], 0
        for s in spans:
            a, b = s["start"], s["end"]
            if b <= last:
                continue
            if a >= last:
                old = text[a:b]
                new = f"[{KINDS[s['kind']].upper()}]" if s["kind"] < 4 else "[NUMBER]" if old.isdigit() else "[NAME]" if old[:1].isupper() else ""
                parts += [text[last:a], new]
            last = b
        return "".join([*parts, text[last:]])

    def run(batches):
        for batch in batches:
            texts = [t.as_py() if s.as_py() is None or t.as_py() is None else replaced(t.as_py(), s.as_py()) for t, s in zip(batch.column(at), batch.column(len(names)))]
            columns = [pa.array(texts, pa.string()) if k == at else c for k, c in enumerate(batch.columns[:-1])]
            yield pa.RecordBatch.from_arrays(columns, names=names)

    return joined.mapInArrow(run, docs.schema)
