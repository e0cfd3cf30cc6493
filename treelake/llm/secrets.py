"""Secret scans with a trigram inverted index per block of documents.

From the syntax tree of each rule's regex a Boolean query over trigrams is derived:
every match must hold the trigrams of one of the literal runs that the regex demands.
A block of documents gets an inverted index, trigram -> sorted document numbers, over
the trigrams that any rule's query names. Evaluating a query intersects and unites
these postings; only the candidates are verified by the regex. A rule without a
mandatory trigram scans every document. The index lower-cases A-Z, so it serves rules
in either case. Blocks are independent: no shuffle, and a block's index is bounded by
its texts.

Results: a null text is empty and has no span. Offsets count code points; the end is
exclusive. Repeated rows are scanned alike; row order and number stay.
"""

from __future__ import annotations

import re
from dataclasses import dataclass
from re import _constants as C
from re import _parser

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import free_name, tidy, utf8_buffers

#: Most literal strings that a query may fan out to before they become trigrams.
FAN_OUT = 64


@dataclass(frozen=True)
class Rule:
    """A kind of secret: a regex over ASCII, and the least length of a group (0: the match)."""

    kind: str
    pattern: str
    group: int = 0
    least: int = 1


def either_case(text: str) -> str:
    """A regex for text whose letters may have either case (ASCII only)."""
    return re.sub("[a-z]", lambda m: f"[{m[0]}{m[0].upper()}]", text)


# The three base kinds.
_NAMES = "|".join(either_case(x) for x in ("password", "passwd", "secret", "token", "api_?key"))
BASE_RULES = (
    Rule("assign", rf"({_NAMES})[\x22\x27]?\x20*[:=]\x20*[\x22\x27]?([A-Za-z0-9+/_.=-]+)", 2, 8),
    Rule("access", "AKIA[A-Z0-9]+", 0, 16),
    Rule("hex", "[0-9a-f]+", 0, 32),
)
MORE_RULES = (
    Rule("hub", "gh[oprsu]_[A-Za-z0-9]+", 0, 40),
    Rule("chat", "xox[abprs]-[A-Za-z0-9-]+", 0, 15),
    Rule("maps", "AIza[A-Za-z0-9_-]+", 0, 39),
    Rule("pay", "sk_live_[A-Za-z0-9]+", 0, 24),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]+\.[A-Za-z0-9_-]+\.[A-Za-z0-9_-]+", 0, 30),
    Rule("pem", "-----BEGIN [A-Z ]*PRIVATE KEY-----", 0, 1),
)


# --- Boolean trigram queries -------------------------------------------------
# A query is True, a trigram, ("and", parts) or ("or", parts).


def _both(parts: list) -> object:
    parts = [p for p in dict.fromkeys(parts) if p is not True]
    return True if not parts else parts[0] if len(parts) == 1 else ("and", tuple(parts))


def _any(parts: list) -> object:
    parts = list(dict.fromkeys(parts))
    return True if True in parts or not parts else parts[0] if len(parts) == 1 else ("or", tuple(parts))


def _needs(strings: set[str]) -> object:
    """The query that holds for any text with one of the strings in it."""
    return _any([_both([s[i : i + 3] for i in range(len(s) - 2)]) for s in sorted(strings)])


def _walk(tree) -> tuple[set[str] | None, object]:
    """(all strings that tree matches, if few; a query that every match meets)."""
    exact, held = {""}, []
    for op, arg in tree:
        strings, query = None, True
        if op is C.LITERAL:
            strings = {chr(arg).lower()}
        elif op is C.IN and all(k is C.LITERAL for k, _ in arg):
            strings = {chr(v).lower() for _, v in arg}
        elif op is C.SUBPATTERN:
            strings, query = _walk(arg[-1])
        elif op is C.BRANCH:
            ways = [_walk(x) for x in arg[1]]
            if all(s is not None for s, _ in ways):
                strings = set().union(*(s for s, _ in ways))
            else:
                query = _any([q if s is None else _needs(s) for s, q in ways])
        elif op in (C.MAX_REPEAT, C.MIN_REPEAT):
            low, high, body = arg
            inner, need = _walk(body)
            if inner is not None and high == 1:
                strings = inner | ({""} if low == 0 else set())
            elif low:
                query = need if inner is None else _needs(inner)
        elif op is C.AT:
            continue
        if strings is not None and len(exact) * len(strings) <= FAN_OUT:
            exact = {a + b for a in exact for b in strings}
            continue
        held += [_needs(exact), query]
        exact = {""} if strings is None else strings
    if not held:
        return exact, _needs(exact)
    return None, _both([*held, _needs(exact)])


def trigram_query(pattern: str) -> object:
    """The Boolean query of a regex; True if no trigram is mandatory."""
    strings, query = _walk(_parser.parse(pattern))
    return query if strings is None else _needs(strings)


def trigrams_of(query: object) -> set[str]:
    if query is True:
        return set()
    return {query} if isinstance(query, str) else set().union(*map(trigrams_of, query[1]))


class BlockIndex:
    """Inverted index over the texts of a block, restricted to a vocabulary of trigrams."""

    def __init__(self, raw: np.ndarray, at: np.ndarray, vocabulary: dict[str, int], lookup: np.ndarray) -> None:
        self.n = len(at) - 1
        self.vocabulary = vocabulary
        self.postings: dict[int, np.ndarray] = {}
        step = 1 << 20
        found_at, found = [], []
        for lo in range(0, max(0, len(raw) - 2), step):
            part = raw[lo : lo + step + 2]
            part = np.where((part >= 65) & (part <= 90), part | 32, part).astype(np.int32)
            ids = lookup[(part[:-2] << 16) | (part[1:-1] << 8) | part[2:]]
            hit = np.flatnonzero(ids)
            found_at.append(hit + lo)
            found.append(ids[hit])
        if found:
            where, which = np.concatenate(found_at), np.concatenate(found).astype(np.int64)
            doc = np.searchsorted(at, where, side="right") - 1
            inside = where + 3 <= at[doc + 1]
            pairs = np.unique(which[inside] * self.n + doc[inside])
            which, doc = np.divmod(pairs, self.n)
            cuts = np.flatnonzero(np.diff(which, prepend=-1))
            for w, docs in zip(which[cuts].tolist(), np.split(doc, cuts[1:]), strict=False):
                self.postings[w] = docs

    def search(self, query: object) -> np.ndarray:
        """Document numbers, sorted, that meet the query."""
        if query is True:
            return np.arange(self.n)
        if isinstance(query, str):
            return self.postings.get(self.vocabulary[query], np.empty(0, np.int64))
        parts = sorted((self.search(q) for q in query[1]), key=len)
        out = parts[0]
        for p in parts[1:]:
            out = np.intersect1d(out, p, assume_unique=True) if query[0] == "and" else np.union1d(out, p)
        return out


class Scanner:
    """Compiled rules with their queries and the trigram vocabulary they share."""

    def __init__(self, rules: tuple[Rule, ...]) -> None:
        self.rules = rules
        self.compiled = [re.compile(r.pattern.encode("ascii")) for r in rules]
        self.queries = [trigram_query(r.pattern) for r in rules]
        words = sorted(set().union(*map(trigrams_of, self.queries)))
        self.vocabulary = {w: i + 1 for i, w in enumerate(words)}
        self.lookup = np.zeros(1 << 24, np.uint16)
        for w, i in self.vocabulary.items():
            a, b, c = w.encode("latin-1")
            self.lookup[a << 16 | b << 8 | c] = i

    def scan(self, texts: pa.Array) -> list[list[tuple[int, int, int]]]:
        """Per text: (start, end, rule number) in code points, by start, then rule."""
        raw, at = utf8_buffers(texts)
        out: list[list[tuple[int, int, int]]] = [[] for _ in range(len(texts))]
        if not len(texts):
            return out
        index = BlockIndex(raw, at, self.vocabulary, self.lookup)
        for k, (rule, regex, query) in enumerate(zip(self.rules, self.compiled, self.queries, strict=True)):
            for d in index.search(query).tolist():
                lo, hi = at[d], at[d + 1]
                if lo == hi:
                    continue
                for m in regex.finditer(raw[lo:hi]):
                    a, b = m.span(rule.group)
                    if b - a >= rule.least:
                        out[d].append((*m.span(), k))
        for d, spans in enumerate(out):
            if spans:
                spans.sort(key=lambda s: (s[0], s[2]))
                body = raw[at[d] : at[d + 1]]
                follow = np.flatnonzero((body & 0xC0) == 0x80)
                if len(follow):
                    edges = np.array([s[:2] for s in spans])
                    edges -= np.searchsorted(follow, edges)
                    out[d] = [(a, b, s[2]) for (a, b), s in zip(edges.tolist(), spans, strict=True)]
        return out


_SPAN = "array<struct<kind:string,start:int,end:int>>"


def scan_documents(docs: DataFrame, rules: tuple[Rule, ...] = BASE_RULES + MORE_RULES, text: str = "text", name: str = "spans") -> DataFrame:
    """docs with a further column of spans (kind, start, end), by start, then rule order; it replaces one of its name.

    Matches are leftmost and non-overlapping per kind; those shorter than the rule's
    least length are dropped afterwards. An empty table gives an empty result.
    """
    docs = docs.drop(name)
    fields = docs.schema.fields
    place = docs.columns.index(text)
    kinds = [r.kind for r in rules]
    arrow_span = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int32()), ("end", pa.int32())]))

    def run(batches):
        scanner = Scanner(rules)
        for batch in batches:
            found = scanner.scan(batch.column(place))
            flat = [s for spans in found for s in spans]
            ends = np.cumsum([0, *map(len, found)]).astype(np.int32)
            items = pa.StructArray.from_arrays(
                [pa.array([kinds[k] for _, _, k in flat], pa.string()), pa.array([a for a, _, _ in flat], pa.int32()), pa.array([b for _, b, _ in flat], pa.int32())], names=["kind", "start", "end"]
            )
            spans = pa.ListArray.from_arrays(pa.array(ends), items).cast(arrow_span)
            yield pa.RecordBatch.from_arrays([*batch.columns, spans], names=[*batch.schema.names, name])
        del scanner
        tidy()

    schema = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in fields] + [f"`{name}` {_SPAN}"])
    return docs.mapInArrow(run, schema)


def span_text(spans) -> F.Column:
    """kind:start:end of every span, comma-joined."""
    one = lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))
    return F.array_join(F.transform(spans, one), ",")


def digests(scanned: DataFrame) -> DataFrame:
    """Counts and digests of the spans found."""
    base = F.filter("spans", lambda s: s["kind"].isin([r.kind for r in BASE_RULES]))
    count = lambda kind: F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("long")
    return scanned.select(
        "doc_id",
        *[count(r.kind).alias(f"n_{r.kind}") for r in BASE_RULES],
        F.sha2(span_text(base), 256).alias("base_sha256"),
        span_text(F.col("spans")).alias("spans"),
    )


def redact(docs: DataFrame, rules: tuple[Rule, ...] = BASE_RULES + MORE_RULES, text: str = "text") -> DataFrame:
    """docs with every span's text replaced by its kind in brackets; overlapping spans become one mark."""
    spans = free_name(docs, "spans__")
    scanned = scan_documents(docs, rules, text, spans)
    merged = F.aggregate(
        spans,
        F.struct(F.lit("").alias("done"), F.lit(0).alias("at")),
        lambda acc, s: F.when(s["end"] <= acc["at"], acc).otherwise(
            F.struct(
                F.when(s["start"] < acc["at"], acc["done"])
                .otherwise(F.concat(acc["done"], F.substring(F.col(text), acc["at"] + 1, s["start"] - acc["at"]), F.lit("["), s["kind"], F.lit("]")))
                .alias("done"),
                s["end"].alias("at"),
            )
        ),
        lambda acc: F.concat(acc["done"], F.substring(F.col(text), acc["at"] + 1, F.length(text))),
    )
    clean = F.when(F.size(spans) > 0, merged).otherwise(F.col(text))
    return scanned.withColumn(text, clean).select(*docs.columns)


def _oracle() -> str:
    """SQL for digests(): per rule, matches and the gaps between them give the places."""
    parts = []
    for k, r in enumerate(BASE_RULES + MORE_RULES):
        # a run of hex digits is maximal, so its least length may stand in the regex
        regex = "[0-9a-f]{32,}" if r.kind == "hex" else r.pattern
        regex = regex.replace("'", "''")
        parts.append(
            f"""select doc_id, {k} as ord, '{r.kind}' as kind, {r.least} as least, regexp_extract_all(t, '{regex}') as m, regexp_extract_all(t, '{regex}', {r.group}) as g, string_split_regex(t, '{regex}') as gaps
            from texts where regexp_matches(t, '{regex}')"""
        )
    base = ", ".join(f"'{r.kind}'" for r in BASE_RULES)
    counts = ", ".join(f"count(s.doc_id) filter (kind = '{r.kind}') as n_{r.kind}" for r in BASE_RULES)
    return f"""
with texts as (select doc_id, coalesce(text, '') as t from documents),
found as ({' union all '.join(parts)}),
placed as (select doc_id, ord, kind, least, g[i] as part, m[i] as whole,
    (list_sum(list_transform(gaps[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(m[1:i - 1], lambda x: length(x))), 0))::bigint as start
  from (select *, unnest(generate_series(1, len(m))) as i from found)),
s as (select doc_id, ord, kind, start, kind || ':' || start || ':' || (start + length(whole)) as span from placed where length(part) >= least)
select d.doc_id, {counts}, sha256(coalesce(string_agg(span, ',' order by start, ord) filter (kind in ({base})), '')) as base_sha256, coalesce(string_agg(span, ',' order by start, ord), '') as spans
from documents d left join s on s.doc_id = d.doc_id group by d.doc_id"""


ORACLE = _oracle()
