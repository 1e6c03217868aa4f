"""Personal data in texts: base patterns, credentials, and terms that give a protected value away.

Base spans are e-mail and IP addresses, card and phone numbers; credentials are long runs that mix letters and digits as no
word does. Every value found is a protected entity, and so is every kind of value ("some e-mail address stands here"). From all
texts, the co-occurrence of entities with all terms of their texts gives the pointwise mutual information of each
term and entity; its ratio to the entity's own information tells how much of the entity the term
discloses. Terms over `generalise` are replaced by the name of what they disclose, terms over `remove` are taken out, at each of
their places in texts with that entity. A pair needs `support` different texts, since a single one proves nothing.

All spans of a text follow from the text, so texts are known by their hash from the first scan on. Terms are counted
in the scan and leave a task as sums; a term travels with a text only if a fixed-size filter says that it discloses one of its entities.

Null text counts as empty, without spans. Patterns run over whole texts in linear time. Repeated
rows give repeated results; for statistics, equal texts count once. Empty table: no rows. Extra columns pass through.
"""

from __future__ import annotations

import hashlib
import re
from collections import Counter

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch, bit_filter, chained, in_filter, read_table, rows_in, tidy

KINDS = ("email", "ip", "card", "phone", "secret", "term")
BASE = KINDS[:4]
#: Patterns; a digit run can't start inside a run whose start has failed, which the look-behinds say.
_AT = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"(?<![0-9])[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+")
_CARD = re.compile(r"(?<![0-9])[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_RUN = re.compile(r"[A-Za-z0-9]{16,}")
_SWITCH = re.compile(r"(?<=[0-9])[A-Za-z]|(?<=[A-Za-z])[0-9]")
_TERM = re.compile(r"[^\W\d_]{3,}")
_LOCAL_CHARS = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i % 2:
            d = d * 2 - 9 if d > 4 else d * 2
        total += d
    return total % 10 == 0


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) in order of start, then kind."""
    out = []
    if "@" in text:
        done = 0
        for m in _AT.finditer(text):
            at = s = m.start()
            while s > done and text[s - 1] in _LOCAL_CHARS:
                s -= 1
            if s < at:
                out.append((s, m.end(), "email"))
                done = m.end()
    for m in _IP.finditer(text):
        if all(len(p := x.lstrip("0")) <= 3 and int(p or "0") <= 255 for x in m[0].split(".")):
            out.append((m.start(), m.end(), "ip"))
    for m in _CARD.finditer(text):
        digits = m[0].replace(" ", "").replace("-", "")
        if 12 <= len(digits) <= 19 and luhn(digits):
            out.append((m.start(), m.end(), "card"))
    if "+" in text:
        for m in _PHONE.finditer(text):
            if 9 <= sum(c.isdigit() for c in m[0]) <= 15:
                out.append((m.start(), m.end(), "phone"))
    return sorted(out, key=lambda x: (x[0], KINDS.index(x[2]), x[1]))


def secret_spans(text: str, base) -> list[tuple[int, int, str]]:
    """Credentials: runs of 16 or more letters and digits that change between both three times, or hold capitals and digits only."""
    out = []
    for m in _RUN.finditer(text):
        run = m[0]
        if (run.isupper() and any(c.isdigit() for c in run) or len(_SWITCH.findall(run)) >= 3) and not any(s < m.end() and m.start() < e for s, e, _ in base):
            out.append((m.start(), m.end(), "secret"))
    return out


def value_spans(text: str) -> tuple[list[tuple[int, int, str]], list[tuple[int, int, str]]]:
    """Base spans, and these with credentials; in order."""
    base = base_spans(text)
    more = secret_spans(text, base)
    return base, sorted(base + more, key=lambda x: (x[0], KINDS.index(x[2]), x[1])) if more else base


def entity_of(kind: str, value: str) -> str:
    """The protected value of a span, free of its spelling."""
    return f"{kind}:" + (value.lower() if kind == "email" else value if kind in ("ip", "secret") else re.sub(r"[^0-9]", "", value))


def _joined(spans) -> str:
    return ",".join(f"{k}:{s}:{e}" for s, e, k in spans)


def _places(text: str, spans) -> dict[str, list[tuple[int, int]]]:
    """Where each term of a text stands, without those that touch a span."""
    out: dict[str, list[tuple[int, int]]] = {}
    closed, i = 0, 0  # spans before i start before the term ends; the furthest of them ends at closed
    for m in _TERM.finditer(text):
        while i < len(spans) and spans[i][0] < m.end():
            closed = max(closed, spans[i][1])
            i += 1
        if closed <= m.start():
            out.setdefault(m[0].lower(), []).append(m.span())
    return out


def pieces(batches, rows: int = 1024):
    """Batches of at most so many rows: texts are Python strings, and results lists, only for one piece at a time."""
    for batch in batches:
        for i in range(0, batch.num_rows, rows):
            yield batch.slice(i, rows)


_SPAN = "array<struct<start:bigint,rank:bigint,kind:string,end:bigint,mark:string>>"
_SPANS = pa.list_(pa.struct([("start", pa.int64()), ("rank", pa.int64()), ("kind", pa.string()), ("end", pa.int64()), ("mark", pa.string())]))
_FOUND = f"n_email bigint, n_ip bigint, n_card bigint, n_phone bigint, base_sha256 string, spans {_SPAN}, entities array<string>, held string"


def _scan(batches):
    """Counts, spans and entities of each text, and the text itself (`held`) if it has an entity."""
    for batch in pieces(batches):
        counts: list[list[int]] = [[] for _ in BASE]
        sums, marked, entities, held = [], [], [], []
        for text in batch.column(2).to_pylist():
            base, spans = value_spans(text) if text else ([], [])
            for column, kind in zip(counts, BASE, strict=True):
                column.append(sum(x[2] == kind for x in base))
            sums.append(hashlib.sha256(_joined(base).encode()).hexdigest())
            marked.append([{"start": s, "rank": KINDS.index(k), "kind": k, "end": e, "mark": f"<{k.upper()}>"} for s, e, k in spans])
            entities.append(sorted({entity_of(k, text[s:e]) for s, e, k in spans} | {k for _, _, k in spans}))
            held.append(text if spans else None)
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), batch.column(1), *(pa.array(c, pa.int64()) for c in counts), pa.array(sums, pa.string()), pa.array(marked, _SPANS), pa.array(entities, pa.list_(pa.string())), pa.array(held, pa.string())],
            ["doc_id", "print", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans", "entities", "held"],
        )


def _summed(counts: Counter, names: list[str]) -> pa.RecordBatch:
    columns = list(zip(*counts, strict=True)) if counts else [() for _ in names]
    out = pa.RecordBatch.from_arrays([*(pa.array(c, pa.string()) for c in columns), pa.array(list(counts.values()), pa.int64())], [*names, "n"])
    counts.clear()
    return out


def _joint_counts(most: int = 1 << 15):
    """How many texts of a task have each entity and term together."""

    def run(batches):
        counts: Counter = Counter()
        for batch in pieces(batches):
            for text, entities in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                terms = _places(text, [(s, e, k) for s, e, k in value_spans(text)[1]])
                for entity in entities:
                    counts.update((entity, t) for t in terms)
                if len(counts) > most:
                    yield _summed(counts, ["entity", "term"])
        yield _summed(counts, ["entity", "term"])

    return run


def _term_counts(at: int, most: int = 1 << 15):
    """How many texts of a task have each term."""

    def run(batches):
        counts: Counter = Counter()
        for batch in pieces(batches):
            for text in batch.column(at).to_pylist():
                if text:
                    counts.update({(t,) for t in _TERM.findall(text.lower())})
                if len(counts) > most:
                    yield _summed(counts, ["term"])
        yield _summed(counts, ["term"])

    return run


def _pair_key(entity, term):
    return F.xxhash64(F.concat(entity, F.lit("\n"), term))


def _disclosing(bits: bytes, size: int):
    """The places of the terms of each text that may disclose one of its entities."""
    spots = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))

    def run(batches):
        table = np.frombuffer(bits, np.uint64)
        for batch in pieces(batches):
            prints, pairs, kinds, places = [], [], [], []
            for print_, text, entities in zip(*(batch.column(c).to_pylist() for c in range(3)), strict=True):
                terms = _places(text, value_spans(text)[1])
                for entity in entities:
                    keys = np.array([xxhash.xxh64_intdigest(f"{entity}\n{t}", seed=42) for t in terms], np.uint64).view(np.int64)
                    for (_, here), key, maybe in zip(terms.items(), keys.tolist(), in_filter(table, size, keys).tolist(), strict=True):
                        if maybe:
                            prints.append(print_)
                            pairs.append(key)
                            kinds.append(entity.split(":", 1)[0])
                            places.append([{"start": s, "end": e} for s, e in here])
            yield pa.RecordBatch.from_arrays([pa.array(prints, pa.int64()), pa.array(pairs, pa.int64()), pa.array(kinds, pa.string()), pa.array(places, spots)], ["print", "pair", "about", "places"])

    return run


def disclosures(texts: DataFrame, found: DataFrame, holders: DataFrame, store: Scratch, *, support: int, least: float) -> DataFrame:
    """(entity, term, share): how much of the entity's information the term gives away, over all different texts.

    texts: print, text; found: print of each row; holders: one row for each text with entities.
    """
    together = holders.select("held", "entities").mapInArrow(tidy(_joint_counts()), "entity string, term string, n bigint")
    joint = store.keep(together.groupBy("entity", "term").agg(F.sum("n").alias("together")).filter(F.col("together") >= support), "joint")
    store.release()
    prints = store.keep(found.groupBy("print").agg(F.count("*").alias("copies")), "prints")
    copied = prints.filter("copies > 1")
    bits, size = bit_filter(copied, "print", copied.count())
    texts = texts.select("print", "text")
    single = texts.mapInArrow(chained(rows_in(bits, size, False), _term_counts(1)), "term string, n bigint")
    copies = texts.mapInArrow(tidy(rows_in(bits, size, True)), texts.schema).dropDuplicates(["print"]).mapInArrow(tidy(_term_counts(1)), "term string, n bigint")
    counted = single.unionByName(copies).groupBy("term").agg(F.sum("n").alias("of_term"))
    entities = holders.select(F.explode("entities").alias("entity")).groupBy("entity").agg(F.count("*").alias("of_entity"))
    total = prints.count()
    both = joint.join(counted, "term").join(entities, "entity")
    own = F.log2(F.lit(float(total)) / F.col("of_entity"))
    mutual = F.log2(F.lit(float(total)) * F.col("together") / (F.col("of_entity") * F.col("of_term")))
    share = F.when(own > 0, mutual / own).otherwise(0.0)
    return store.keep(both.select("entity", "term", share.alias("share")).filter(F.col("share") >= least), "disclosures")


def _by_print(rows: DataFrame, told: DataFrame, salts: int = 8) -> DataFrame:
    """Rows with what is told of their text's hash, if anything; a text with very many copies goes to several tasks."""
    spread = told.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return rows.withColumn("salt", F.floor(F.rand(7) * salts).cast("int")).join(spread, ["print", "salt"], "left").drop("salt")


def _searched(texts: DataFrame, store: Scratch, support: int, generalise: float, remove: float) -> tuple[DataFrame, DataFrame]:
    """What the scan found in each row (doc_id, print, ...), and (print, terms) for texts with disclosing terms. texts: doc_id, print, text."""
    found = store.keep(texts.mapInArrow(tidy(_scan), f"doc_id {dict(texts.dtypes)['doc_id']}, print bigint, {_FOUND}"), "found")
    holders = store.keep(found.filter("held is not null").select("print", "held", "entities").dropDuplicates(["print"]), "holders")
    shares = disclosures(texts, found, holders, store, support=support, least=generalise).select(_pair_key("entity", "term").alias("pair"), "share")
    store.release()
    bits, size = bit_filter(shares, "pair", shares.count())
    hits = holders.select("print", "held", "entities").mapInArrow(tidy(_disclosing(bits, size)), "print bigint, pair bigint, about string, places array<struct<start:bigint,end:bigint>>")
    hits = hits.join(shares, "pair").select("print", "share", "about", F.explode("places").alias("x")).groupBy("print", "x.start", "x.end").agg(F.max(F.struct("share", "about")).alias("m"))
    mark = F.when(F.col("m.share") >= remove, "").otherwise(F.concat(F.lit("<"), F.upper("m.about"), F.lit(" TERM>")))
    term = F.struct("start", F.lit(KINDS.index("term")).cast("bigint").alias("rank"), F.lit("term").alias("kind"), "end", mark.alias("mark"))
    return found, store.keep(hits.groupBy("print").agg(F.collect_list(term).alias("terms")), "term-spans")


def _merged(spans: str, terms: str):
    return F.sort_array(F.concat(spans, F.coalesce(terms, F.array().cast(_SPAN))))


def _texts_of(docs: DataFrame, text_col: str, *more):
    text = F.col(f"`{text_col}`").cast("string")
    return docs.select(*more, F.xxhash64(text).alias("print"), text.alias("text"))


def find_pii(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", support: int = 3, generalise: float = 0.75, remove: float = 0.95, store: Scratch | None = None) -> DataFrame:
    """doc_id, print (hash of the text), counts of base spans, base_sha256, and spans: (start, rank, kind, end, mark) of base spans, credentials and disclosing terms; mark: what stands for it."""
    store = store or Scratch(docs.sparkSession, "pii")
    found, terms = _searched(_texts_of(docs, text_col, F.col(f"`{id_col}`").alias("doc_id")), store, support, generalise, remove)
    columns = ["doc_id", "print", "n_email", "n_ip", "n_card", "n_phone", "base_sha256"]
    with_terms = _by_print(found.filter("held is not null").select(*columns, "spans"), terms).select(*columns, _merged("spans", "terms").alias("spans"))
    return found.filter("held is null").select(*columns, "spans").unionByName(with_terms)


def _masked(text_at: int):
    """Replaces the spans in the text, a field of the row; overlapping ones are one."""

    def run(batches):
        for batch in pieces(batches):
            out = []
            for text, spans in zip(batch.column(0).field(text_at).cast(pa.string()).to_pylist(), batch.column(1).to_pylist(), strict=True):
                parts, done = [], 0
                for x in spans or ():
                    if x["start"] >= done:
                        parts += [text[done : x["start"]], x["mark"]]
                    done = max(done, x["end"])
                out.append("".join([*parts, text[done:]]) if text is not None else None)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.string())], ["row", "text"])

    return run


def sanitise(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", support: int = 3, generalise: float = 0.75, remove: float = 0.95, store: Scratch | None = None) -> DataFrame:
    """docs with personal data and disclosing terms replaced in the text; all other columns as they are."""
    store = store or Scratch(docs.sparkSession, "pii")
    found, terms = _searched(_texts_of(docs, text_col, F.col(f"`{id_col}`").alias("doc_id")), store, support, generalise, remove)
    spans = found.filter("held is not null").select("print", "spans").dropDuplicates(["print"])
    told = store.keep(spans.join(terms, "print", "left").select("print", _merged("spans", "terms").alias("spans")), "to-mask")
    bits, size = bit_filter(told, "print", told.count())
    row = F.struct(*(F.col(f"`{c}`") for c in docs.columns))
    rows = docs.select(F.xxhash64(F.col(f"`{text_col}`").cast("string")).alias("print"), row.alias("row"))
    clean = rows.mapInArrow(tidy(rows_in(bits, size, False)), rows.schema).select("row.*")
    maybe = rows.mapInArrow(tidy(rows_in(bits, size, True)), rows.schema)
    done = _by_print(maybe, told).select("row", "spans")
    done = done.mapInArrow(tidy(_masked(docs.columns.index(text_col))), maybe.select("row", F.lit("").alias("text")).schema)
    return clean.unionByName(done.select(*((F.col("text") if c == text_col else F.col(f"row.`{c}`")).alias(c) for c in docs.columns)))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find_pii(read_table(spark, sf_dir, "documents"))
    text = F.array_join(F.transform("spans", lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))), ",")
    return found.select("doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", text.alias("spans"), F.size("spans").cast("bigint").alias("n_spans"))
