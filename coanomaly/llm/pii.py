"""Personal data: fixed formats as seeds, and bootstrapped contexts that find what the formats miss.

Seeds are the spans of four formats. A *pattern* is the words beside a value, with what stands between: the word before
(``phone: ``, ``reach me at ``), the two words before, or the word after; a delimiter is not needed. An *instance* is a
value that is a seed or has a plausible shape for a kind. A pattern scores by the share of all its places in the texts,
ordinary words included, that hold confident instances; an instance has noisy-or over its patterns. A pattern of high
score and enough distinct confident instances is trusted, its instances become confident, and so on until no pattern and
no instance is added. Values beside trusted patterns that touch no base span are added.

Defined results: null text is empty text; repeated rows give repeated rows; null doc_ids are kept; an empty table
gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import re
from bisect import bisect_left, bisect_right
from collections import Counter
from operator import add

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import broadcast_if_small, cut_lineage, row_key, table

KINDS = ["email", "ip", "card", "phone"]
#: Broadcast limit of masking: documents with spans (a key and a few places each).
MAX_MASKED = 500_000
_AT = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
# a run of digits is tried from its start alone, or a long one would take quadratic time
_DOTTED = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++)+")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_RUN = re.compile(r"(?<!\w)\+?\(?[0-9][0-9\x20().-]*[0-9]")
_ADDRESS = re.compile(r"[0-9A-Fa-f]*(?:[.:][0-9A-Fa-f]*){3,}")
_TWO_MARKS = re.compile(r"[.:][0-9A-Fa-f]*[.:]")
_HEX = frozenset("0123456789ABCDEFabcdef.:")
_ENDS_MAIL = frozenset(" \t\r\n\"'<>()[],;:=#@")
_WORD = re.compile(r"\w+")
_GAP = re.compile(r"(\W+)")
_SPACE = re.compile(r"\s+")
#: Patterns that are counted in one pass over the texts; more take further passes.
PASS_PATTERNS = 200_000
#: Broadcast limit of trusted patterns and of patterns with their counts.
MAX_PATTERNS = 200_000


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if i % 2 == 0 else 2 * d - 9 * (d > 4)
    return total % 10 == 0


def _digits(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind, end) of the fixed formats, by start and then kind. Linear in the text, for digit runs as well."""
    out = []
    if "@" in text:
        free = 0  # what an earlier address used
        for m in _AT.finditer(text):
            start = m.start()
            while start > free and text[start - 1] in _LOCAL:
                start -= 1
            if start < m.start():
                out.append((start, 0, m.end()))
                free = m.end()
    for m in _DOTTED.finditer(text):
        parts, at = m[0].split("."), m.start()
        for i in range(0, len(parts) - 3, 4):
            four = parts[i : i + 4]
            size = sum(map(len, four)) + 3
            if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in four):
                out.append((at, 1, at + size))
            at += size + 1
    for m in _CARD.finditer(text):
        if m.end() - m.start() >= 12 and 12 <= len(d := _digits(m[0])) <= 19 and luhn(d):
            out.append((m.start(), 2, m.end()))
    if "+" in text:
        out += [(m.start(), 3, m.end()) for m in _PHONE.finditer(text) if 9 <= len(_digits(m[0])) <= 15]
    return sorted(out)


def plausible(value: str) -> list[int]:
    """Kinds that a value in a field could be, by shape alone."""
    n = len(_digits(value))
    bare = n + sum(value.count(c) for c in " ().-+") == len(value)
    rules = ("@" in value[1:-1], n > 0 and _ADDRESS.fullmatch(value) is not None, bare and 12 <= n <= 19, bare and 7 <= n <= 15)
    return [k for k, ok in enumerate(rules) if ok]


def candidates(text: str, base: list[tuple[int, int, int]]) -> list[tuple[int, int, list[int]]]:
    """(start, end, kinds) of values of a plausible shape that touch no base span and no other candidate."""
    found, n = [], len(text)
    at = text.find("@")
    while at >= 0:
        start, end = at, at + 1
        low = found[-1][1] if found else 0
        while start > low and text[start - 1] not in _ENDS_MAIL and not text[start - 1].isspace():
            start -= 1
        while end < n and text[end] not in _ENDS_MAIL and not text[end].isspace():
            end += 1
        while end > at and text[end - 1] in ".!?":
            end -= 1
        if start < at and end > at + 1:
            found.append((start, end))
        at = text.find("@", max(end, at + 1))
    done = 0
    for m in _TWO_MARKS.finditer(text):
        if m.start() < done:
            continue
        start, end = m.start(), m.end()
        while start > done and text[start - 1] in _HEX:
            start -= 1
        while end < n and text[end] in _HEX:
            end += 1
        done = end
        if text[start] in ".:" and text[start : start + 2] != "::":  # a delimiter before the value
            start += 1
        while end > start and text[end - 1] in ".:" and text[end - 2 : end] != "::":
            end -= 1
        if not (start and text[start - 1].isalnum() or end < n and text[end].isalnum()):
            found.append((start, end))
    found += [m.span() for m in _RUN.finditer(text)]
    out, taken = [], sorted((s, e) for s, _, e in base)
    starts, furthest = [s for s, _ in taken], []
    for _, e in taken:
        furthest.append(max(e, furthest[-1]) if furthest else e)
    last = 0
    for s, e in sorted(set(found), key=lambda x: (x[0], -x[1])):
        i = bisect_left(starts, e)  # base spans that start before the end
        if s >= last and not (i and furthest[i - 1] > s) and (kinds := plausible(text[s:e])):
            out.append((s, e, kinds))
            last = e
    return out


def before(gap: str) -> str:
    """What stands between a word and a value; the value's own plus and bracket aside."""
    return _SPACE.sub(" ", gap).rstrip("+(")


def after(gap: str) -> str:
    return _SPACE.sub(" ", gap)


class _Known(dict):
    """Results of a function of short texts."""

    def __init__(self, f):
        super().__init__()
        self.f = f

    def __missing__(self, key):
        if len(self) >= 50_000:
            self.clear()
        self[key] = out = self.f(key)
        return out


def short(pattern: str) -> str:
    return pattern if len(pattern) <= 80 else hashlib.blake2b(pattern.encode("utf-8", "replace"), digest_size=16).hexdigest()


def contexts(text: str, spans: list[tuple[int, int]]) -> list[list[str | None]]:
    """The three patterns of each span: word before, two words before, word after; None where there is no such word."""
    words = [m.span() for m in _WORD.finditer(text)] if spans else []
    starts, ends = [s for s, _ in words], [e for _, e in words]
    out = []
    for s, e in spans:
        own: list[str | None] = [None, None, None]
        i = bisect_right(ends, s) - 1
        if i >= 0 and not (i + 1 < len(words) and starts[i + 1] < s) and ends[i] < s:
            own[0] = text[starts[i] : ends[i]].lower() + before(text[ends[i] : s])
            if i:
                own[1] = text[starts[i - 1] : ends[i - 1]].lower() + before(text[ends[i - 1] : starts[i]]) + own[0]
        j = bisect_left(starts, e)
        if j < len(words) and starts[j] > e and not (j and ends[j - 1] > e):
            own[2] = after(text[e : starts[j]]) + text[starts[j] : ends[j]].lower()
        out.append([p and short(p) for p in own])
    return out


def count_contexts(texts, wanted: frozenset[str]) -> Counter:
    """How often each wanted pattern stands in the texts, before or after whatever it may be."""
    out, b, a = Counter(), _Known(before), _Known(after)
    has, hashed = wanted.__contains__, any(len(p) == 32 for p in wanted)
    for text in texts:
        parts = _GAP.split(text)
        words, gaps = [w.lower() for w in parts[::2]], parts[1::2]
        if words and not words[0]:  # the text starts with a gap
            words, gaps = words[1:], gaps[1:]
        left = list(map(add, words, map(b.__getitem__, gaps)))
        if words and not words[-1]:
            words.pop()  # the gap at the end is before nothing
            left = left[: len(words) - 1]
        for keys in (left, map(add, left, left[1:]), map(add, map(a.__getitem__, gaps), words[1:])):
            out.update(filter(has, map(short, keys) if hashed else keys))
    return out


def spell(spans) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in spans)


_VALUES = "array<struct<inst:string,start:int,end:int,seed:boolean,kinds:array<int>,patterns:array<string>>>"


def read_spans(docs: DataFrame) -> DataFrame:
    """Base spans and instances of each row."""
    schema = T.StructType([docs.schema["doc_id"]] + T._parse_datatype_string(f"th long, base array<struct<start:int,kind:int,end:int>>, base_sha256 string, vals {_VALUES}").fields)
    from pyspark.sql.pandas.types import to_arrow_schema

    arrow = to_arrow_schema(schema)

    def run(batches):
        for batch in batches:
            base, sha, found = [], [], []
            for text in batch.column("text").to_pylist():
                text = text or ""
                spans = base_spans(text)
                base.append([{"start": s, "kind": k, "end": e} for s, k, e in spans])
                sha.append(hashlib.sha256(spell(spans).encode()).hexdigest())
                every = [(s, e, [k], True) for s, k, e in spans] + [(*c, False) for c in candidates(text, spans)]
                beside = contexts(text, [v[:2] for v in every])
                found.append([{"inst": hashlib.blake2b(text[s:e].encode("utf-8", "replace"), digest_size=12).hexdigest(), "start": s, "end": e, "seed": seed, "kinds": ks, "patterns": ps} for (s, e, ks, seed), ps in zip(every, beside, strict=True)])
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").cast(arrow[0].type), batch.column("th"), *(pa.array(x, f.type) for x, f in zip((base, sha, found), list(arrow)[2:], strict=True))], schema=arrow)

    return docs.select("doc_id", F.xxhash64("text").alias("th"), "text").mapInArrow(run, schema)


def count_patterns(docs: DataFrame, patterns: DataFrame) -> DataFrame:
    """(pattern, n): places of each pattern in all texts, whatever stands there."""
    sc, total = docs.sparkSession.sparkContext, patterns.count()
    texts, out = docs.select("text"), None
    blocks = max(1, -(-total // PASS_PATTERNS))
    for i in range(blocks if total else 0):
        shared = sc.broadcast(frozenset(r.pattern for r in patterns.where(F.pmod(F.xxhash64("pattern"), F.lit(blocks)) == i).collect()))

        def run(batches, shared=shared):
            counts = Counter()
            for batch in batches:
                counts += count_contexts((t for t in map(lambda x: x.as_py(), batch.column("text")) if t), shared.value)
            yield pa.RecordBatch.from_arrays([pa.array(list(counts), pa.string()), pa.array(list(counts.values()), pa.int64())], names=["pattern", "n"])

        part = cut_lineage(texts.mapInArrow(run, "pattern string, n long").groupBy("pattern").agg(F.sum("n").alias("n")))
        out = part if out is None else out.unionByName(part)
    return out if out is not None else patterns.select("pattern", F.lit(0).cast("long").alias("n"))


def trust(docs: DataFrame, places: DataFrame, min_seeds: int, min_score: float) -> DataFrame:
    """(pattern, kind, score, seeds) of the trusted patterns.

    ``places`` has pattern, form, inst, seed, kind. A pattern can only be trusted if it has ``min_seeds`` distinct instances of
    a kind, so only those are counted in the texts. Confident instances never leave, so the rounds end.
    """
    edges = cut_lineage(places.groupBy("pattern", "form", "kind", "inst").agg(F.count("*").alias("m"), F.max("seed").alias("seed")))
    able = edges.groupBy("pattern", "kind").agg(F.count("*").alias("k")).where(F.col("k") >= min_seeds).select("pattern").distinct()
    able = cut_lineage(able)
    n_able = able.count()
    counted = count_patterns(docs, able)
    edges = edges.join(broadcast_if_small(able.join(counted, "pattern", "left"), n_able, MAX_PATTERNS), "pattern")
    edges = cut_lineage(edges.withColumn("sure", F.max("seed").over(Window.partitionBy("inst", "kind")).cast("int")).drop("seed"))
    while True:
        seeds = F.sum("sure").cast("long").alias("seeds")
        held = F.greatest(F.coalesce("n", F.lit(0)), F.col("held"))
        first = edges.groupBy("pattern", "kind").agg(F.sum(F.col("m") * F.col("sure")).alias("s"), F.max("n").alias("n"), F.sum("m").alias("held"), seeds)
        first = first.select("pattern", "kind", "seeds", held.alias("n_all"), (F.col("s") / held).alias("p"))
        told = edges.join(broadcast_if_small(first.where("p > 0"), n_able, MAX_PATTERNS), ["pattern", "kind"])
        told = told.groupBy("inst", "kind", "form").agg((1 - F.exp(F.sum(F.log1p(-F.least("p", F.lit(0.999)))))).alias("c")).groupBy("inst", "kind").agg(F.max("c").alias("c"))
        second = edges.join(told, ["inst", "kind"]).groupBy("pattern", "kind").agg(F.sum(F.col("m") * F.greatest(F.col("sure").cast("double"), "c")).alias("s"))
        scored = second.join(first, ["pattern", "kind"]).select("pattern", "kind", (F.col("s") / F.col("n_all")).alias("score"), "seeds")
        trusted = cut_lineage(scored.where((F.col("seeds") >= min_seeds) & (F.col("score") >= min_score)))
        n_trusted = trusted.count()
        if not n_trusted:
            return trusted
        new = cut_lineage(edges.where("sure = 0").join(broadcast_if_small(trusted, n_trusted, MAX_PATTERNS), ["pattern", "kind"], "left_semi").select("inst", "kind").distinct().withColumn("now", F.lit(1)))
        if new.isEmpty():
            return trusted
        edges = cut_lineage(edges.join(new, ["inst", "kind"], "left").withColumn("sure", F.greatest("sure", F.coalesce("now", F.lit(0)))).drop("now"))


def find(docs: DataFrame, min_seeds: int = 3, min_score: float = 0.6) -> DataFrame:
    """One row for each row of docs: counts of base spans, their digest, and all spans.

    A pattern is trusted from ``min_seeds`` distinct confident instances and a score of ``min_score``.
    """
    rows = cut_lineage(read_spans(docs).withColumn("row", F.monotonically_increasing_id()))
    seen = rows.select("row", F.explode("vals").alias("f")).select("row", "f.*")
    seen = seen.select("row", "inst", "start", "end", "seed", "kinds", F.posexplode("patterns").alias("form", "pattern")).where(F.col("pattern").isNotNull())
    seen = seen.withColumn("kind", F.explode("kinds")).drop("kinds")
    trusted = trust(docs, seen, min_seeds, min_score)
    new = seen.where(~F.col("seed")).join(broadcast_if_small(trusted, trusted.count(), MAX_PATTERNS), ["pattern", "kind"])
    # the best kind for a place; places of one document don't overlap
    best = Window.partitionBy("row", "start").orderBy(F.desc("score"), "kind")
    added = new.withColumn("i", F.row_number().over(best)).where("i = 1").groupBy("row").agg(F.collect_list(F.struct("start", "kind", "end")).alias("added"))
    n = lambda k: F.size(F.filter("base", lambda s: s.kind == k)).cast("long").alias(f"n_{KINDS[k]}")
    every = F.array_sort(F.concat("base", F.coalesce("added", F.array().cast("array<struct<start:int,kind:int,end:int>>"))))
    names = F.array(*map(F.lit, KINDS))
    text = F.array_join(F.transform(every, lambda s: F.concat_ws(":", F.get(names, s.kind), s.start.cast("string"), s.end.cast("string"))), ",")
    return rows.join(added, "row", "left").select("doc_id", *map(n, range(4)), "base_sha256", text.alias("spans"), every.alias("found"), "th")


def op4_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find(table(spark, sf_dir, "documents")).drop("found", "th")


def mask(docs: DataFrame, **limits) -> DataFrame:
    """The documents with each span replaced by ``[KIND]``; overlapping spans are masked as one."""
    found = find(docs, **limits).where(F.size("found") > 0).select(row_key(th=F.col("th")).alias("_key"), F.col("found").alias("_found"))
    found = cut_lineage(found.dropDuplicates(["_key"]))
    # walk the spans from left to right: text so far, end of what is done
    start = F.struct(F.lit("").alias("out"), F.lit(0).alias("done"))
    names = F.array(*[F.lit(f"[{k.upper()}]") for k in KINDS])

    def step(acc, s):
        fresh = s.start >= acc.done
        out = F.when(fresh, F.concat(acc.out, F.substring(F.col("text"), acc.done + 1, s.start - acc.done), F.get(names, s.kind))).otherwise(acc.out)
        return F.struct(out.alias("out"), F.greatest(acc.done, s.end).alias("done"))

    whole = F.aggregate("_found", start, step, lambda acc: F.concat(acc.out, F.substring(F.col("text"), acc.done + 1, F.length("text"))))
    rows = docs.withColumn("_key", row_key()).join(broadcast_if_small(found, found.count(), MAX_MASKED), "_key", "left")
    return rows.withColumn("text", F.when(F.col("_found").isNotNull(), whole).otherwise(F.col("text"))).select(*docs.columns)
