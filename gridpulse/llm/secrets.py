"""Secrets in texts, by patterns and by sliding-window entropy, in Spark's own functions only.

Base patterns are applied leftmost first and without overlap, each kind on its
own; matches that are too short are dropped afterwards.  Besides, candidate
strings (long runs of one character class) are scanned by a window of fixed
width.  The window's counts change by one character in and one out, and so
does the sum of c * log2 c, from which its Shannon entropy follows; integers
make it exact, and the counts are packed twelve to a number, so that a step
costs the same few operations for any width.  Windows at or above the class's
threshold are united where they overlap or touch, each union being a span,
unless an allow-list pattern matches the candidate.  What base spans cover is
taken out of the spans; a rest counts if it still is as long as a window.

Offsets are code points, end exclusive.  Null texts count as empty and have no
spans; a text of any length is scanned whole.  Repeated rows have equal spans,
and an empty table gives an empty result.  Extra columns pass through; those
named like a result, in any case, are replaced by it, but not by the stage,
which returns the columns that it got.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridpulse.llm.text import as_before, bound, in_parts, numbered, place_of, running, running_sums, table, with_results


@dataclass(frozen=True)
class Kind:
    name: str
    pattern: str
    least: int
    group: int = 0


@dataclass(frozen=True)
class Entropy:
    name: str
    symbols: str  # inside of a bracket expression
    least: int
    window: int
    bits: float
    must: tuple[str, ...] = ()  # patterns that a candidate has to contain

    @property
    def limit(self) -> int:
        """The largest sum of c * log2 c, in millionths, of a window with enough entropy."""
        return math.floor(1e6 * self.window * (math.log2(self.window) - self.bits))


def millionths(most: int) -> list[int]:
    """c * log2 c in millionths for c from 0 to ``most``."""
    return [0, *(round(1e6 * c * math.log2(c)) for c in range(1, most + 1))]


def either_case(word: str) -> str:
    return "".join(f"[{c.upper()}{c}]" if c.isalpha() else c for c in word)


KEYWORDS = "|".join(map(either_case, ("password", "passwd", "secret", "token", "api_?key")))

BASE = (
    Kind("assign", rf"({KEYWORDS})[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)", 8, 2),
    Kind("access", r"AKIA[A-Z0-9]+", 16),
    Kind("hex", r"[0-9a-f]{32,}", 32),  # a run of 32 or more is one match either way
)

CLASSES = (
    Entropy("entropy_hex", "0-9A-Fa-f", 32, 20, 3.0, ("[0-9]", "[A-Fa-f]")),
    Entropy("entropy_base64", "A-Za-z0-9+/_=-", 20, 20, 3.75, ("[0-9]", "[A-Z]", "[a-z]")),
    # of letters in one case, several digits have to tell a key from prose; runs of hexadecimal digits are the first class's
    Entropy("entropy_lower", "A-Za-z0-9+/_=-", 20, 20, 3.75, ("^[a-z0-9]*$", "[0-9].*[0-9].*[0-9]", "[g-z]")),
    Entropy("entropy_upper", "A-Za-z0-9+/_=-", 20, 20, 3.75, ("^[A-Z0-9]*$", "[0-9].*[0-9].*[0-9]", "[G-Z]")),
)

ALLOWED = (
    "[Ee][Xx][Aa][Mm][Pp][Ll][Ee]",
    "[Pp][Ll][Aa][Cc][Ee][Hh][Oo][Ll][Dd][Ee][Rr]",
    "[Cc][Hh][Aa][Nn][Gg][Ee][-_]?[Mm][Ee]",
    "^[0-9A-Fa-f]{8}-[0-9A-Fa-f]{4}-[0-9A-Fa-f]{4}-[0-9A-Fa-f]{4}-[0-9A-Fa-f]{12}$",
)


@dataclass(frozen=True)
class Scan:
    base: tuple[Kind, ...] = BASE
    classes: tuple[Entropy, ...] = CLASSES
    allowed: tuple[str, ...] = field(default=ALLOWED)


SPAN = "array<struct<start:bigint,rank:int,end:bigint>>"


def _located(text: Column, pattern: str, keep, rank: int, group: int = 0) -> Column:
    """Spans of the matches that ``keep`` accepts, found from the lengths of matches and of what lies between."""
    hits, gaps = F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), F.split(text, pattern, -1)
    inner = F.regexp_extract_all(text, F.lit(pattern), F.lit(group)) if group else hits
    parts = F.zip_with(hits, F.slice(gaps, 1, F.size(hits)), lambda h, g: F.struct(F.length(h).cast("bigint").alias("size"), F.length(g).cast("bigint").alias("gap")))
    parts = F.zip_with(parts, inner, lambda p, i: F.struct(p["size"].alias("size"), p["gap"].alias("gap"), keep(i).alias("wanted")))

    def spans(ps: Column) -> Column:
        ahead = running_sums(F.transform(ps, lambda p: p["gap"] + p["size"]))
        all_ = F.zip_with(ps, ahead, lambda p, at: F.struct((at + p["gap"]).alias("start"), F.lit(rank).alias("rank"), (at + p["gap"] + p["size"]).alias("end"), p["wanted"].alias("wanted")))
        return F.transform(F.filter(all_, lambda s: s["wanted"]), lambda s: F.struct(s["start"], s["rank"], s["end"]))

    return F.when(text.rlike(pattern), bound(parts, spans)).otherwise(F.array().cast(SPAN))


#: Counts of characters in one number, each of so many values, which a window has to stay under.
PACKED, VALUES = 12, 32


def hot_parts(word: Column, how: Entropy) -> Column:
    """The unions (``first`` to ``last``, end exclusive) of the windows of ``word``, of ASCII characters, with enough entropy."""
    if how.window >= VALUES:
        raise ValueError(f"a window has less than {VALUES} characters")
    table_ = F.array(*map(F.lit, millionths(how.window)))
    units = F.array(*[F.lit(VALUES**k).cast("bigint") for k in range(PACKED)])
    none = F.array().cast("array<struct<first:bigint,last:bigint>>")

    def scan(codes: Column) -> Column:
        def count(state: Column, code: Column) -> Column:
            return F.pmod(F.floor(F.get(state["counts"], F.floor(code / PACKED).cast("int")) / F.get(units, code % PACKED)), F.lit(VALUES)).cast("int")

        def slide(state: Column, i: Column) -> Column:
            coming = F.get(codes, i)
            going = F.when(i >= how.window, F.get(codes, i - how.window)).otherwise(F.lit(-1))
            c_in, c_out = count(state, coming), count(state, F.greatest(going, F.lit(0)))
            more = F.get(table_, c_in + 1) - F.get(table_, c_in)
            less = F.when(going >= 0, F.get(table_, c_out) - F.get(table_, c_out - 1)).otherwise(F.lit(0))
            total = F.when(coming == going, state["total"]).otherwise(state["total"] + more - less)

            def moved(c: Column, k: Column) -> Column:
                into, out_of = F.floor(coming / PACKED) == k, (going >= 0) & (F.floor(going / PACKED) == k)
                return (c + F.when(into, F.get(units, coming % PACKED)).otherwise(F.lit(0)) - F.when(out_of, F.get(units, going % PACKED)).otherwise(F.lit(0))).cast("bigint")

            hot = (i >= how.window - 1) & (total <= how.limit)
            fresh = F.struct((i - how.window + 1).cast("bigint").alias("first"), (i + 1).cast("bigint").alias("last"))
            longer = F.struct(state["open"]["first"].alias("first"), fresh["last"].alias("last"))
            apart = state["open"].isNull() | (state["open"]["last"] < fresh["first"])
            return F.struct(
                F.transform(state["counts"], moved).alias("counts"),
                total.cast("int").alias("total"),
                F.when(hot & state["open"].isNotNull() & apart, F.concat(state["done"], F.array(state["open"]))).otherwise(state["done"]).alias("done"),
                F.when(~hot, state["open"]).when(apart, fresh).otherwise(longer).alias("open"),
            )

        start = F.struct(
            F.array_repeat(F.lit(0).cast("bigint"), -(-128 // PACKED)).alias("counts"),
            F.lit(0).alias("total"),
            none.alias("done"),
            F.lit(None).cast("struct<first:bigint,last:bigint>").alias("open"),
        )
        end = F.aggregate(F.sequence(F.lit(0), F.size(codes) - 1), start, slide)
        return bound(end, lambda e: F.when(e["open"].isNull(), e["done"]).otherwise(F.concat(e["done"], F.array(e["open"]))))

    # the characters are split off once, for getting at them by place
    return bound(F.transform(F.filter(F.split(word, ""), lambda c: c != ""), lambda c: F.ascii(c)), scan)


def _hot_spans(text: Column, how: Entropy, rank: int):
    """The parts of a run, a span of ``text``, that have enough entropy."""

    def spans(run: Column) -> Column:
        word = F.substring(text, run["start"].cast("int") + 1, (run["end"] - run["start"]).cast("int"))
        return F.transform(hot_parts(word, how), lambda p: F.struct((run["start"] + p["first"]).alias("start"), F.lit(rank).alias("rank"), (run["start"] + p["last"]).alias("end")))

    return spans


def _outside(base: Column, least: int):
    """What ``base``, spans in order of their starts, leaves of a span, in pieces of ``least`` or more."""

    def left(span: Column) -> Column:
        over = F.filter(base, lambda b: (b["start"] < span["end"]) & (span["start"] < b["end"]))

        def piece(a: Column, b: Column) -> Column:
            return F.when(b - a >= least, F.array(F.struct(a.alias("start"), span["rank"].alias("rank"), b.alias("end")))).otherwise(F.array().cast(SPAN))

        def cut(state: Column, b: Column) -> Column:
            return F.struct(F.greatest(state["at"], b["end"]).alias("at"), F.concat(state["left"], piece(state["at"], b["start"])).alias("left"))

        start = F.struct(span["start"].alias("at"), F.array().cast(SPAN).alias("left"))
        return F.when(F.size(over) == 0, F.array(span)).otherwise(F.aggregate(over, start, cut, lambda s: F.concat(s["left"], piece(s["at"], span["end"]))))

    return left


def _candidate(word: Column, how: Entropy, allowed: tuple[str, ...]) -> Column:
    ok = F.lit(True)
    for p in how.must:
        ok = ok & word.rlike(p)
    for p in allowed:
        ok = ok & ~word.rlike(p)
    return ok


def located(docs: DataFrame, text: str, scan: Scan) -> tuple[DataFrame, str]:
    """The columns of ``docs`` by number, ``base_spans`` and ``spans``, and the name of the text's column."""
    rows, (own,) = numbered(docs, text)
    whole = F.col("whole")
    found = rows.withColumn("whole", F.coalesce(F.col(own), F.lit("")))
    kinds = [f"kind{rank}" for rank in range(len(scan.base))]
    for rank, kind in enumerate(scan.base):
        found = found.withColumn(kinds[rank], _located(whole, kind.pattern, lambda s, k=kind: F.length(s) >= k.least, rank, kind.group))
    found = found.withColumn("base_spans", F.array_sort(F.concat(*kinds)) if kinds else F.array().cast(SPAN)).drop(*kinds)
    more = []
    for k, how in enumerate(scan.classes):
        rank = len(scan.base) + k
        runs = _located(whole, f"(?<![{how.symbols}])[{how.symbols}]{{{how.least},}}", lambda s, how=how: _candidate(s, how, scan.allowed), rank)
        found = found.withColumn(f"runs{k}", runs)
        hot = F.flatten(F.transform(F.col(f"runs{k}"), _hot_spans(whole, how, rank)))
        found = found.withColumn(f"hot{k}", F.when(F.size(f"runs{k}") > 0, hot).otherwise(F.array().cast(SPAN)))
        left = F.flatten(F.transform(F.col(f"hot{k}"), _outside(F.col("base_spans"), how.window)))
        found = found.withColumn(f"more{k}", F.when(F.size(f"hot{k}") > 0, left).otherwise(F.array().cast(SPAN)))
        more.append(f"more{k}")
    return found.withColumn("spans", F.array_sort(F.concat("base_spans", *more))).select(*rows.columns, "base_spans", "spans"), own


def find(docs: DataFrame, text: str = "text", scan: Scan = Scan()) -> DataFrame:
    """``docs`` with ``base_spans`` and ``spans``, arrays of start, kind rank and end in order of start and kind."""
    return with_results(located(docs, text, scan)[0], docs.columns, ["base_spans", "spans"])


def listed(spans: Column, scan: Scan = Scan()) -> Column:
    """``kind:start:end`` of each span, joined by commas."""
    names = F.array(*[F.lit(k.name) for k in (*scan.base, *scan.classes)])
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.get(names, s["rank"]), s["start"].cast("string"), s["end"].cast("string"))), ",")


def redacted(text: Column, spans: Column, mark: str = "[SECRET]") -> Column:
    """``text`` with each united span replaced by ``mark``; spans are in order of their starts."""

    def cut(part: Column) -> Column:
        """The text before each span of a part, with the mark; it is taken out of the part's text, not out of the whole."""
        first, last = F.get(part, F.lit(0))["after"], F.element_at(part, -1)["start"]
        piece = lambda own: F.transform(part, lambda s: F.concat(F.substring(own, (s["after"] - first).cast("int") + 1, (s["start"] - s["after"]).cast("int")), F.lit(mark)))
        return bound(F.substring(text, first.cast("int") + 1, (last - first).cast("int")), piece)

    def pieces(all_: Column) -> Column:
        reach = running(F.transform(all_, lambda s: s["end"]), F.greatest)
        # a span that begins inside of what is replaced already only makes that longer
        fresh = F.filter(F.zip_with(all_, reach, lambda s, r: F.struct(s["start"].alias("start"), r.alias("after"))), lambda s: s["start"] >= s["after"])
        return bound(fresh, lambda f: F.flatten(F.transform(in_parts(f), cut)))

    tail = F.substring(text, F.array_max(F.transform(spans, lambda s: s["end"])).cast("int") + 1, F.length(text))
    return F.when(F.size(spans) > 0, F.concat(F.array_join(bound(spans, pieces), ""), tail)).otherwise(text)


def query(spark, sf_dir: str) -> DataFrame:
    found = find(table(spark, sf_dir, "documents").select("doc_id", "text"))
    count = lambda rank: F.size(F.filter("base_spans", lambda s: s["rank"] == rank)).cast("long")
    return found.select("doc_id", count(0).alias("n_assign"), count(1).alias("n_access"), count(2).alias("n_hex"), F.sha2(listed(F.col("base_spans")), 256).alias("base_sha256"), listed(F.col("spans")).alias("spans"))


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets are replaced in place; no document goes."""
    found, text = located(docs, "text", Scan())
    found = found.withColumn(text, redacted(F.col(text), F.col("spans")))
    if "n_chars" in (c.lower() for c in docs.columns):
        n = place_of(docs.columns, "n_chars")
        found = found.withColumn(f"_{n}", F.when(F.size("spans") > 0, F.length(text).cast(docs.schema[n].dataType)).otherwise(F.col(f"_{n}")))
    return as_before(found, docs.columns)


def _sql_text(pattern: str) -> str:
    return "'" + pattern.replace("'", "''").replace('\\"', '"') + "'"


def _sql_spans(rank: int, name: str, pattern: str, least: int, group: int) -> str:
    p = _sql_text(pattern)
    return f"""
  SELECT doc_id, {rank} AS rank, '{name}' AS kind, h.hit AS hit, h.inner AS inner_,
         CAST(list_sum(list_transform(list_slice(gaps, 1, h.i), lambda x: length(x))) + coalesce(list_sum(list_transform(list_slice(hits, 1, h.i - 1), lambda x: length(x))), 0) AS BIGINT) AS a
  FROM (SELECT doc_id, hits, regexp_split_to_array(t, {p}) AS gaps,
               unnest(list_transform(range(1, len(hits) + 1), lambda i: {{'i': i, 'hit': hits[i], 'inner': inners[i]}})) AS h
        FROM (SELECT doc_id, t, regexp_extract_all(t, {p}) AS hits, regexp_extract_all(t, {p}, {group}) AS inners FROM d)
        WHERE len(hits) > 0)
  WHERE length(h.inner) >= {least}"""


def _sql_windows(k: int, how: Entropy) -> str:
    must = "".join(f" AND regexp_matches(hit, '{p}')" for p in how.must) + "".join(f" AND NOT regexp_matches(hit, '{p}')" for p in ALLOWED)
    g = "[" + ", ".join(map(str, millionths(how.window))) + "]"
    return f"""
  SELECT doc_id, rank, kind, run, min(pos) AS a, max(pos) + {how.window} AS b
  FROM (SELECT *, sum(fresh) OVER (PARTITION BY doc_id, run ORDER BY pos) AS part
        FROM (SELECT *, CASE WHEN pos - lag(pos) OVER (PARTITION BY doc_id, run ORDER BY pos) <= {how.window} THEN 0 ELSE 1 END AS fresh
              FROM (SELECT doc_id, rank, kind, run, run + o AS pos, sum({g}[c + 1]) AS s
                    FROM (SELECT doc_id, rank, kind, a AS run, o, ch, count(*) AS c
                          FROM (SELECT doc_id, rank, kind, a, o, unnest(string_split(substr(hit, o + 1, {how.window}), '')) AS ch
                                FROM (SELECT doc_id, rank, kind, a, hit, CAST(unnest(range(0, length(hit) - {how.window} + 1)) AS BIGINT) AS o FROM raw{k} WHERE TRUE{must}))
                          GROUP BY ALL)
                    GROUP BY ALL)
              WHERE s <= {how.limit}))
  GROUP BY doc_id, rank, kind, run, part"""


#: Windows counted afresh one by one, instead of incrementally.
ORACLE = (
    "WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents), base AS (SELECT doc_id, rank, kind, a, a + length(hit) AS b FROM ("
    + " UNION ALL ".join(_sql_spans(i, k.name, k.pattern, k.least, k.group) for i, k in enumerate(BASE))
    + "))"
    + "".join(f", raw{k} AS ({_sql_spans(len(BASE) + k, h.name, f'[{h.symbols}]{{{h.least},}}', h.least, 0)})" for k, h in enumerate(CLASSES))
    + ", extra AS ("
    + " UNION ALL ".join(_sql_windows(k, h) for k, h in enumerate(CLASSES))
    + f"""), over AS (
  SELECT e.doc_id, e.rank, e.kind, e.a, e.b, x.a AS ba, x.b AS bb,
         max(x.b) OVER (PARTITION BY e.doc_id, e.rank, e.a ORDER BY x.a, x.rank ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS reach
  FROM extra e JOIN base x ON x.doc_id = e.doc_id AND x.a < e.b AND e.a < x.b),
spans AS (
  SELECT doc_id, rank, kind, a, b, true AS is_base FROM base UNION ALL
  SELECT doc_id, rank, kind, a, b, false FROM extra e WHERE NOT EXISTS (SELECT 1 FROM base x WHERE x.doc_id = e.doc_id AND x.a < e.b AND e.a < x.b) UNION ALL
  SELECT doc_id, rank, kind, coalesce(greatest(a, reach), a), ba, false FROM over WHERE ba - coalesce(greatest(a, reach), a) >= {CLASSES[0].window} UNION ALL
  SELECT doc_id, rank, kind, greatest(a, max(bb)), b, false FROM over GROUP BY doc_id, rank, kind, a, b HAVING b - greatest(a, max(bb)) >= {CLASSES[0].window}),
"""
    + """s AS (
  SELECT doc_id, count(*) FILTER (kind = 'assign') AS n_assign, count(*) FILTER (kind = 'access') AS n_access, count(*) FILTER (kind = 'hex') AS n_hex,
         string_agg(kind || ':' || a || ':' || b, ',' ORDER BY a, rank) FILTER (is_base) AS base,
         string_agg(kind || ':' || a || ':' || b, ',' ORDER BY a, rank) AS spans
  FROM spans GROUP BY doc_id)
SELECT doc_id, coalesce(n_assign, 0)::BIGINT AS n_assign, coalesce(n_access, 0)::BIGINT AS n_access, coalesce(n_hex, 0)::BIGINT AS n_hex,
       sha256(coalesce(base, '')) AS base_sha256, coalesce(spans, '') AS spans
FROM d LEFT JOIN s USING (doc_id)"""
)
