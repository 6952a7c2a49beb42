"""State machines over text columns."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import carriers
from ..formats import geojson
from ..machine import markup, pushdown
from ..machine import spark as M
from ..machine.core import convergence, from_rules, lift_many, lift_maps, pattern_machine
from ..machine.folds import FlushMachine, FoldMachine
from ..registry import query
from .common import G1, with_

BLOCK = 256
TH = "(length(text) - length(replace(text, 'th', ''))) // 2"


def _blocks(spark, sf_dir, size=BLOCK):
    return M.cut_column(carriers.table(spark, sf_dir, "documents"), "doc_id", "text", size)


@query("fm_match_count", f"SELECT doc_id AS key, CAST({TH} AS BIGINT) AS n FROM documents WHERE length(text) > 0")
def _(spark, sf_dir):
    machine = pattern_machine(b"th")
    return M.count(M.lift_blocks(_blocks(spark, sf_dir), machine), machine.start)


def _offsets(spark, sf_dir, how: str) -> DataFrame:
    machine = pattern_machine(b"anan")
    blocks = _blocks(spark, sf_dir)
    frags = M.lift_blocks(blocks, machine)
    starts = M.resolve_starts(frags, machine.start, "tree" if how == "tree" else "scan", fan=8)
    return M.rerun(blocks, starts, machine) if how == "rerun" else M.select(frags, starts)


ANAN = "SELECT doc_id AS key, CAST(count(*) AS BIGINT) AS n, CAST(sum(i + 3) AS BIGINT) AS offs FROM (SELECT doc_id, unnest(range(1, length(text))) AS i, text FROM documents WHERE length(text) > 0) WHERE substr(text, i, 4) = 'anan' AND strlen(substr(text, 1, i - 1)) >= 0 GROUP BY doc_id".replace("sum(i + 3)", "sum(strlen(substr(text, 1, i - 1)) + 3)")
for _how in ("select", "rerun", "tree"):

    @query("fm_match_offsets" if _how == "select" else f"fm_match_offsets_{_how}", ANAN)
    def _(spark, sf_dir, how=_how):
        return _offsets(spark, sf_dir, how).groupBy("key").agg(F.count("*").alias("n"), F.sum("off").alias("offs"))


FRAGMENT_MAPS = """
WITH d AS (SELECT doc_id, encode(text) AS b, strlen(text) AS n FROM documents WHERE length(text) > 0),
k AS (SELECT doc_id, b, n, unnest(range((n + 255) // 256)) AS block FROM d),
x AS (SELECT doc_id, block, least(256, n - block * 256) AS len, hex(b) AS h FROM k),
e AS (SELECT doc_id, block, len, substr(h, (block * 256 + len - 1) * 2 + 1, 2) AS last, CASE WHEN len > 1 THEN substr(h, (block * 256 + len - 2) * 2 + 1, 2) END AS prev FROM x)
SELECT doc_id AS key, CAST(block AS BIGINT) AS block, CASE WHEN last = '74' THEN 1 WHEN last = '68' AND prev = '74' THEN 2 ELSE 0 END::BIGINT AS end0,
CASE WHEN last = '74' THEN 1 WHEN last = '68' AND (prev = '74' OR len = 1) THEN 2 ELSE 0 END::BIGINT AS end1 FROM e"""


@query("fm_fragment_maps", FRAGMENT_MAPS)
def _(spark, sf_dir):
    f = M.lift_blocks(_blocks(spark, sf_dir), pattern_machine(b"th"))
    return f.select("key", "block", F.get("ends", F.lit(0)).alias("end0"), F.get("ends", F.lit(1)).alias("end1"))


@query("fm_fragment_maps_doubling", FRAGMENT_MAPS)
def _(spark, sf_dir):
    """The same maps by composing byte maps pairwise."""
    machine = pattern_machine(b"th")

    def run(batches):
        for b in batches:
            maps = [lift_maps(machine, d) for d in b.column("data").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("key"), b.column("block"), pa.array([m[0] for m in maps], pa.int64()), pa.array([m[1] for m in maps], pa.int64())], names=["key", "block", "end0", "end1"])

    return _blocks(spark, sf_dir).mapInArrow(run, "key bigint, block bigint, end0 bigint, end1 bigint")


@query("fm_convergence", """
WITH d AS (SELECT doc_id, hex(encode(text)) AS h, strlen(text) AS n FROM documents WHERE length(text) > 0),
k AS (SELECT doc_id, h, n, unnest(range((n + 255) // 256)) AS block FROM d)
SELECT doc_id AS key, CAST(block AS BIGINT) AS block, CASE WHEN substr(h, block * 512 + 1, 2) <> '68' THEN 1 WHEN n - block * 256 > 1 THEN 2 END::BIGINT AS symbols FROM k""")  # fmt: skip
def _(spark, sf_dir):
    machine = pattern_machine(b"th")

    def run(batches):
        for b in batches:
            found = [convergence(machine, d) for d in b.column("data").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("key"), b.column("block"), pa.array(found, pa.int64())], names=["key", "block", "symbols"])

    return _blocks(spark, sf_dir).mapInArrow(run, "key bigint, block bigint, symbols bigint")


@query("fm_live_states", """
WITH d AS (SELECT doc_id, encode(text) AS b, strlen(text) AS n FROM documents WHERE length(text) > 0),
k AS (SELECT doc_id, n, hex(b) AS h, unnest(range((n + 255) // 256)) AS block FROM d),
x AS (SELECT doc_id, block, least(256, n - block * 256) AS len, h FROM k)
SELECT doc_id AS key, CAST(block AS BIGINT) AS block, CASE WHEN len = 1 AND substr(h, block * 512 + 1, 2) = '68' THEN 2 ELSE 1 END AS live FROM x""")
def _(spark, sf_dir):
    """End states that are left: of a pattern of two bytes two can be, in blocks of one byte."""
    return M.live_states(M.lift_blocks(_blocks(spark, sf_dir), pattern_machine(b"th")))


CLEAN = "regexp_replace(regexp_replace(html, '<!--.*?-->', '', 'gs'), '(<(script|style)[^>]*>).*?(</(script|style)>)', '\\1\\3', 'gs')"


def tags(spark, sf_dir, size=512, machine=None) -> DataFrame:
    """page_id, data, at: of each page the bytes and the machine's positions in order, all in one row."""
    pages = carriers.table(spark, sf_dir, "pages")
    machine = machine or markup.machine()
    frags = M.lift_blocks(M.cut_column(pages, "page_id", "html", size), machine)
    at = M.select(frags, M.resolve_starts(frags, machine.start)).groupBy("key").agg(F.array_sort(F.collect_list("off")).alias("at"))
    return pages.join(at, pages.page_id == at.key).select("page_id", F.col("html").cast("binary").alias("data"), "at")


def names_at(data, at):
    """The tag at each position: name, or /name. A tag is put out one byte behind its '<', a raw element's end at its name's last letter."""
    text = lambda o, n: F.lower(F.substring(data, o, F.lit(n)).cast("string"))
    raw = lambda o, r: text(o - (len(r) + 1 - 1), len(r) + 2) == "</" + r
    ends = lambda o: F.when(raw(o, "script"), F.lit("/script")).when(raw(o, "style"), F.lit("/style"))
    return F.transform(at, lambda o: F.coalesce(ends(o), F.regexp_extract(text(o, 40), "^<(/?[a-z][a-z0-9]*)", 1)))


@query("fm_tags", f"SELECT page_id, CAST(len(regexp_extract_all({CLEAN}, '<[/a-zA-Z]')) AS BIGINT) AS n_tags FROM pages")
def _(spark, sf_dir):
    """Only counts are wanted, so fragments are folded to counts and no position is selected."""
    machine = markup.machine()
    frags = M.lift_blocks(M.cut_column(carriers.table(spark, sf_dir, "pages"), "page_id", "html", 512), machine)
    return M.count(frags, machine.start).select(F.col("key").alias("page_id"), F.col("n").alias("n_tags"))


@query("fm_tag_names", f"""WITH t AS (SELECT page_id, unnest(regexp_extract_all({CLEAN}, '</?[a-zA-Z][a-zA-Z0-9]*')) AS tag FROM pages)
SELECT page_id, lower(substr(tag, 2)) AS tag, CAST(count(*) AS BIGINT) AS n FROM t WHERE tag NOT LIKE '</%' GROUP BY 1, 2""")
def _(spark, sf_dir):
    rows = tags(spark, sf_dir)
    named = rows.select("page_id", F.explode(names_at(F.col("data"), F.col("at"))).alias("tag")).where("tag <> '' and tag not like '/%'")
    return named.groupBy("page_id", "tag").agg(F.count("*").alias("n"))


@query("fm_links", f"SELECT page_id, CAST(len(regexp_extract_all({CLEAN}, '<a[ >]')) AS BIGINT) AS links, CAST(len(regexp_extract_all({CLEAN}, '</p>')) AS BIGINT) AS paragraph_ends FROM pages")
def _(spark, sf_dir):
    rows = tags(spark, sf_dir, 97)
    piece = lambda o, n: F.substring("data", o, F.lit(n)).cast("string")
    count = lambda test: F.size(F.filter("at", test)).cast("bigint")
    return rows.select("page_id", count(lambda o: piece(o, 3).rlike("^<a[ >]")).alias("links"), count(lambda o: piece(o, 4) == "</p>").alias("paragraph_ends"))


VOID = ("br", "img", "meta", "link", "hr", "input")
PATH = "html/body/article/p"


@query("fm_path", f"""
WITH t AS (SELECT page_id, list_prepend('0|', list_transform(regexp_extract_all({CLEAN}, '</?[a-zA-Z][^<>]*>'), lambda x: CASE WHEN x LIKE '</%' THEN '/' WHEN x LIKE '%/>' THEN '' ELSE lower(regexp_extract(x, '<([a-zA-Z0-9]+)', 1)) END)) AS tags FROM pages),
f AS (SELECT page_id, list_reduce(tags, lambda s, x: CASE WHEN x = '' OR x IN {VOID!r} THEN s WHEN x = '/' THEN regexp_replace(s, '/[^/|]*$', '')
  WHEN split_part(s, '|', 2) || '/' || x = '/{PATH}' THEN CAST(CAST(split_part(s, '|', 1) AS INT) + 1 AS VARCHAR) || '|' || split_part(s, '|', 2) || '/' || x ELSE s || '/' || x END) AS s FROM t)
SELECT page_id, CAST(split_part(s, '|', 1) AS BIGINT) AS n FROM f""")
def _(spark, sf_dir):
    """Elements at a path: the open elements are the stack of a pushdown fold over the machine's positions."""
    rows = tags(spark, sf_dir, 300, markup.self_closing())
    closes = lambda o: F.substring("data", o + 1, F.lit(1)) == F.lit(b">")
    steps = F.zip_with("at", names_at(F.col("data"), F.col("at")), lambda o, name: F.when(closes(o), F.lit(">")).otherwise(name))
    goal = F.array(*map(F.lit, PATH.split("/")))
    zero = F.struct(F.array().cast("array<string>").alias("open"), F.lit(0).alias("n"), F.lit(False).alias("hit"), F.lit(False).alias("held"))
    keep = lambda s, stack, n, hit, held: F.struct(stack.alias("open"), n.alias("n"), hit.alias("hit"), held.alias("held"))

    def step(s, x):
        # an element that closes itself is known at its '>': what its name opened and counted is taken back
        undo = keep(s, F.when(s["held"], F.slice(s["open"], 1, F.greatest(F.size(s["open"]) - 1, F.lit(0)))).otherwise(s["open"]), s["n"] - F.when(s["held"] & s["hit"], 1).otherwise(0), F.lit(False), F.lit(False))
        close = keep(s, F.slice(s["open"], 1, F.greatest(F.size(s["open"]) - 1, F.lit(0))), s["n"], F.lit(False), F.lit(False))
        grown = F.concat(s["open"], F.array(x))
        hit = grown == goal
        push = keep(s, grown, s["n"] + F.when(hit, 1).otherwise(0), hit, F.lit(True))
        same = keep(s, s["open"], s["n"], F.lit(False), F.lit(False))
        return F.when(x == ">", undo).when(x.startswith("/"), close).when((x == "") | x.isin(*VOID), same).otherwise(push)

    return rows.select("page_id", F.aggregate(steps, zero, step)["n"].cast("bigint").alias("n"))


#: The step of a tag's end that shows it to be self-closing.
SELF = 2


@query("fm_depth_max", f"""
WITH t AS (SELECT page_id, unnest(regexp_extract_all({CLEAN}, '</?[a-zA-Z][^<>]*>')) AS tag, generate_subscripts(regexp_extract_all({CLEAN}, '</?[a-zA-Z][^<>]*>'), 1) AS i FROM pages),
d AS (SELECT page_id, sum(CASE WHEN tag LIKE '</%' THEN -1 WHEN lower(regexp_extract(tag, '<([a-zA-Z0-9]+)', 1)) IN ('br', 'img', 'meta', 'link', 'hr', 'input') OR tag LIKE '%/>' THEN 0 ELSE 1 END) OVER (PARTITION BY page_id ORDER BY i) AS depth FROM t)
SELECT page_id, CAST(max(depth) AS BIGINT) AS depth FROM d GROUP BY page_id""")
def _(spark, sf_dir):
    """Nesting of elements: +1 and -1 at the machine's positions, the running sum's maximum by an ordered fold.

    A self-closing tag is known at its '>', so the fold holds the last step back until the next position.
    """
    rows = tags(spark, sf_dir, 300, markup.self_closing())
    closes = lambda o: F.substring("data", o + 1, F.lit(1)) == F.lit(b">")
    steps = F.zip_with("at", names_at(F.col("data"), F.col("at")), lambda o, name: F.when(closes(o), SELF).when(name.startswith("/"), -1).when(name.isin(*VOID), 0).otherwise(1))
    zero = F.struct(F.lit(0).alias("d"), F.lit(None).cast("int").alias("m"), F.lit(None).cast("int").alias("held"))
    apply = lambda a, held: F.struct((a["d"] + F.coalesce(a["held"], F.lit(0))).alias("d"), F.greatest(a["m"], a["d"] + a["held"]).alias("m"), held.alias("held"))
    run = F.aggregate(steps, zero, lambda a, x: F.when(x == SELF, F.struct(a["d"].alias("d"), a["m"].alias("m"), F.least(a["held"], F.lit(0)).alias("held"))).otherwise(apply(a, x)), lambda a: apply(a, F.lit(None).cast("int")))
    return rows.select("page_id", run["m"].cast("bigint").alias("depth"))


@query("fm_csv_fields", "SELECT doc_id AS key, CAST(2 + 2 * (length(text) - length(replace(text, chr(10), ''))) AS BIGINT) AS separators FROM documents WHERE text IS NOT NULL")
def _(spark, sf_dir):
    """Separators outside quotes of rendered rows: each line quoted, its own quotes doubled, holding tabs inside its quotes that do not count."""
    d = carriers.table(spark, sf_dir, "documents").where("text is not null")
    lines = F.transform(F.split("text", "\n", -1), lambda x: F.concat(F.lit('"'), F.replace(x, F.lit('"'), F.lit('""')), F.lit('\tx"\t1\n')))
    text = d.select("doc_id", F.concat_ws("", lines).alias("t"))
    machine = csv_machine()
    return M.count(M.lift_blocks(M.cut_column(text, "doc_id", "t", BLOCK), machine), machine.start).select("key", "n").withColumnRenamed("n", "separators")


def csv_machine():
    """Tabs and line ends outside quotes."""
    return from_rules("out", lambda s, b: (("in" if s == "out" else "out") if b == 34 else s, s == "out" and b in (9, 10)))


@query("fm_json_filter", "SELECT event_id FROM events WHERE CAST(json_extract(props, '$.k') AS INT) > 50")
def _(spark, sf_dir):
    """A filter on a member, by the lexer with a path filter: nothing else of the text is parsed."""
    e = carriers.table(spark, sf_dir, "events").select("event_id", F.col("props").cast("binary").alias("data"))

    def run(batches):
        for b in batches:
            found = [pushdown.extract(d, ["k"]) if d else None for d in b.column("data").to_pylist()]
            yield b.filter(pa.array([v is not None and v > 50 for v in found], pa.bool_())).select(["event_id"])

    return e.mapInArrow(run, "event_id bigint")


@query("fm_json_filter_jvm", "SELECT event_id FROM events WHERE CAST(json_extract(props, '$.k') AS INT) > 50")
def _(spark, sf_dir):
    e = carriers.table(spark, sf_dir, "events")
    return e.where(F.get_json_object("props", "$.k").cast("int") > 50).select("event_id")


@query("fm_geometry_forms", f"{with_(G1)} SELECT id, CAST(sum(length(CAST(CAST(x AS BIGINT) AS VARCHAR)) + length(CAST(CAST(y AS BIGINT) AS VARCHAR)) + 6) + any_value((SELECT length(CAST(CAST(w.x AS BIGINT) AS VARCHAR)) + length(CAST(CAST(w.y AS BIGINT) AS VARCHAR)) FROM v w WHERE w.id = v.id AND w.j = 0)) + 7 AS BIGINT) AS closes_at, 4 AS states, true AS agree FROM v GROUP BY id".replace("4 AS states", "5::BIGINT AS states"))
def _(spark, sf_dir):
    """The grammar of nested coordinates as a finite, a nondeterministic and a pushdown machine over the text of each shape."""
    text = carriers.polygons(spark, sf_dir).select("id", geojson.coordinates("ring").cast("binary").alias("data"))
    finite, guessed = pushdown.geometry_finite(3), pushdown.geometry_nondeterministic(3)

    def run(batches):
        for b in (w.slice(i, 500) for w in batches for i in range(0, w.num_rows, 500)):
            rows, data = [], b.column("data").to_pylist()
            both = [lift_many(m, data, [m.start]) for m in (finite, guessed)]
            for d, f, g in zip(data, *both, strict=True):
                one, two = f.apply(finite.start), g.apply(guessed.start)
                fits, three = pushdown.geometry_pushdown(d)
                rows.append((three[-1] if three else -1, fits and list(one[1]) == list(two[1]) == three and one[0] == finite.start))
            yield pa.RecordBatch.from_arrays([b.column("id"), pa.array([r[0] for r in rows], pa.int64()), pa.array([finite.n] * len(rows), pa.int64()), pa.array([r[1] for r in rows], pa.bool_())], names=["id", "closes_at", "states", "agree"])

    return text.mapInArrow(run, "id bigint, closes_at bigint, states bigint, agree boolean")


@query("fm_json_variant", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def _(spark, sf_dir):
    e = carriers.table(spark, sf_dir, "events")
    return e.select("event_id", F.try_variant_get(F.try_parse_json("props"), "$.k", "bigint").alias("k"))


FOLD_SUM = FoldMachine(lambda q: (1, int(q)), lambda a, b: (a[0] + b[0], a[1] + b[1]), (0, 0))
CHAIN = FoldMachine(lambda x: x, lambda s, x: (s * 31 + x) % 1000003, 0, associative=False)
#: Symbols are (whether a gap lies before the event, its value); a gap puts out the session before it.
SESSIONS = FlushMachine(lambda x: (1, x[1]), lambda a, b: (a[0] + b[0], a[1] + b[1]), (0, 0.0), lambda x: x[0] == "gap", lambda s: s)


@query("fm_fold_sum_machine", "SELECT l_returnflag, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS quantity FROM lineitem GROUP BY 1")
def _(spark, sf_dir):
    """The fold machine's fragments, one a key and batch, merged in any order."""
    rows = M.fold_rows(carriers.table(spark, sf_dir, "lineitem"), "l_returnflag", ["l_quantity"], FOLD_SUM)
    both = F.from_json("result", "array<bigint>")
    return rows.select("l_returnflag", both[0].alias("n"), both[1].alias("quantity"))


@query("fm_fold_sum", "SELECT l_returnflag, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS quantity FROM lineitem GROUP BY 1")
def _(spark, sf_dir):
    return carriers.table(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.count("*").alias("n"), F.sum("l_quantity").cast("bigint").alias("quantity"))


CHAIN_SQL = "SELECT user_id, list_reduce(list_prepend(0::BIGINT, list(event_id ORDER BY ts, event_id)), lambda s, x: (s * 31 + x) % 1000003) AS chain FROM events GROUP BY user_id"


@query("fm_fold_nonassoc", CHAIN_SQL)
def _(spark, sf_dir):
    """An order-dependent fold: fragments keep their symbols, in blocks of the order, until they can run."""
    e = carriers.table(spark, sf_dir, "events").select("user_id", "event_id", "ts")
    rows = M.fold_rows(e, "user_id", ["event_id"], CHAIN, order=["ts", "event_id"])
    return rows.select("user_id", F.col("result").cast("bigint").alias("chain"))


@query("fm_fold_nonassoc_jvm", CHAIN_SQL)
def _(spark, sf_dir):
    """The same as an ordered aggregate in the JVM."""
    e = carriers.table(spark, sf_dir, "events").groupBy("user_id").agg(F.array_sort(F.collect_list(F.struct("ts", "event_id"))).alias("v"))
    return e.select("user_id", F.aggregate("v", F.lit(0).cast("bigint"), lambda s, x: (s * 31 + x["event_id"]) % 1000003).alias("chain"))


SESSIONS_SQL = """
WITH g AS (SELECT user_id, event_id, ts, value, CASE WHEN date_diff('second', lag(ts) OVER o, ts) > 86400 OR lag(ts) OVER o IS NULL THEN 1 ELSE 0 END AS cut FROM events WINDOW o AS (PARTITION BY user_id ORDER BY ts, event_id)),
s AS (SELECT *, sum(cut) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS session FROM g)
SELECT user_id, CAST(session AS BIGINT) AS session, count(*) AS n, round(sum(value), 2) AS total FROM s GROUP BY 1, 2"""  # fmt: skip


@query("fm_flush_sessions_jvm", SESSIONS_SQL)
def _(spark, sf_dir):
    """A gap of over a day flushes the running state."""
    from pyspark.sql import Window

    o = Window.partitionBy("user_id").orderBy("ts", "event_id")
    gap = F.unix_timestamp(F.col("ts").cast("timestamp")) - F.unix_timestamp(F.lag("ts").over(o).cast("timestamp"))
    e = carriers.table(spark, sf_dir, "events").withColumn("cut", F.when(gap.isNull() | (gap > 86400), 1).otherwise(0))
    s = e.withColumn("session", F.sum("cut").over(o))
    return s.groupBy("user_id", "session").agg(F.count("*").alias("n"), F.round(F.sum("value"), 2).alias("total"))


@query("fm_flush_sessions", SESSIONS_SQL)
def _(spark, sf_dir):
    """The flush machine: fragments of blocks in time order are head, whole sessions and tail; a last gap closes the last session."""
    from pyspark.sql import Window

    o = Window.partitionBy("user_id").orderBy("ts", "event_id")
    gap = F.unix_timestamp(F.col("ts").cast("timestamp")) - F.unix_timestamp(F.lag("ts").over(o).cast("timestamp"))
    e = carriers.table(spark, sf_dir, "events").select("user_id", "ts", "event_id", "value", (F.coalesce(gap, F.lit(0)) > 86400).alias("cut"), F.lead("ts").over(o).isNull().alias("last"))
    symbols = F.array_compact(F.array(F.when(F.col("cut"), F.struct(F.lit("gap").alias("k"), F.lit(0.0).alias("v"))), F.struct(F.lit("event").alias("k"), F.col("value").cast("double").alias("v")), F.when(F.col("last"), F.struct(F.lit("gap").alias("k"), F.lit(0.0).alias("v")))))
    rows = e.select("user_id", "ts", "event_id", F.posexplode(symbols).alias("i", "s")).select("user_id", "ts", "event_id", "i", "s.k", "s.v")
    found = M.fold_rows(rows, "user_id", ["k", "v"], SESSIONS, order=["ts", "event_id", "user_id", "i"])
    outs = found.select("user_id", F.posexplode(F.from_json("result", "array<array<double>>")).alias("i", "o"))
    return outs.select("user_id", (F.col("i") + 1).cast("bigint").alias("session"), F.col("o")[0].cast("bigint").alias("n"), F.round(F.col("o")[1], 2).alias("total"))
