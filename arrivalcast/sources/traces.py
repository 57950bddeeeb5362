"""Query logs derived from the given tables.

No given table holds SQL text. Each source row is an invocation of an application
function and emits the statements of that function; how often depends on the time,
which plants the patterns that the methods are to find. Everything is a pure function
of the columns, so DuckDB can rebuild a log from the same text with a few tokens
exchanged (``dialect``). Spark makes a text once for all of its repetitions (``folded_log``).

Log rows: query_id, minute (since 1990-01-01), func, shape, sql_text. ``func`` and
``shape`` are planted truth and read by tests and measures only.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .tables import even, read

FUNCS = ("view", "click", "purchase", "signup", "error")
PRIORITIES = ("1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW")
GROUPS = ("AF", "AO", "NF", "NO", "RF", "RO")
#: Statements of each function; shape 1 says the same as shape 0 in another order.
SHAPES = (
    (
        "SELECT o_orderkey, o_totalprice FROM orders WHERE o_custkey = ~u~ AND o_totalprice > ~v~",
        "SELECT o_orderkey, o_totalprice FROM orders WHERE o_totalprice > ~v~ AND o_custkey = ~u~",
        "SELECT c_name, c_acctbal FROM customer WHERE c_custkey = ~u~",
        "SELECT c.c_name, o.o_totalprice FROM customer c JOIN orders o ON c.c_custkey = o.o_custkey WHERE c.c_mktsegment = 'BUILDING' AND o.o_orderdate BETWEEN '1995-0~d~-01' AND '1996-01-01'",
        "SELECT * FROM lineitem WHERE l_orderkey = ~e~ ORDER BY l_quantity LIMIT ~k~",
        "SELECT p_name FROM part WHERE p_type LIKE 'STEEL~d~%'",
    ),
    (
        "SELECT p_name, p_size FROM part WHERE p_partkey = ~k~ AND p_size > ~d~",
        "SELECT p_size, p_name FROM part WHERE p_partkey = ~k~ AND p_size > ~d~",
        "SELECT l_suppkey, sum(l_quantity) FROM lineitem WHERE l_partkey = ~k~ GROUP BY l_suppkey HAVING sum(l_quantity) > ~v~",
        "SELECT p_partkey FROM part WHERE p_brand IN ('Brand#1~d~', 'Brand#2~d~', 'Brand#3~d~')",
        "UPDATE part SET p_retailprice = ~v~ WHERE p_partkey = ~k~",
        "SELECT s.s_name, n.n_name FROM supplier s JOIN nation n ON s.s_nationkey = n.n_nationkey WHERE n.n_nationkey = ~d~",
    ),
    (
        "SELECT l_linenumber, l_extendedprice FROM lineitem WHERE l_orderkey = ~e~ AND l_discount < 0.0~d~",
        "SELECT l_linenumber, l_extendedprice FROM lineitem WHERE l_discount < 0.0~d~ AND l_orderkey = ~e~",
        "SELECT l.l_quantity FROM customer c JOIN orders o ON c.c_custkey = o.o_custkey JOIN lineitem l ON o.o_orderkey = l.l_orderkey WHERE c.c_custkey = ~u~",
        "SELECT l_returnflag, sum(l_extendedprice) FROM lineitem WHERE l_shipdate < '1997-0~d~-15' GROUP BY l_returnflag",
        "INSERT INTO orders (o_orderkey, o_custkey, o_totalprice, o_comment) VALUES (~e~, ~u~, ~v~, NULL)",
        "INSERT INTO lineitem (l_orderkey, l_partkey) VALUES (~e~, 1)~tuples~",
    ),
    (
        "SELECT c_custkey, c_acctbal FROM customer WHERE c_nationkey = ~d~ AND c_acctbal > -~v~",
        "SELECT c_acctbal, c_custkey FROM customer WHERE c_nationkey = ~d~ AND c_acctbal > -~v~",
        "SELECT count(*) FROM customer WHERE c_mktsegment = 'SEG~d~'",
        "SELECT c_custkey FROM customer WHERE c_name = 'it''s ~u~'",
        "SELECT c_custkey FROM customer WHERE c_acctbal BETWEEN -~v~ AND ~v~",
        "SELECT n.n_name FROM nation n JOIN region r ON n.n_regionkey = r.r_regionkey WHERE r.r_name = 'ASIA~d~'",
    ),
    (
        "SELECT event_id, value FROM events WHERE user_id = ~u~ AND event_type = 'error~d~'",
        "SELECT event_id, value FROM events WHERE event_type = 'error~d~' AND user_id = ~u~",
        "SELECT event_id FROM events WHERE ts > '2024-01-0~d~' ORDER BY ts LIMIT ~k~",
        "SELECT event_type, avg(value) FROM events WHERE user_id = ~u~ GROUP BY event_type",
        "DELETE FROM events WHERE event_id = ~e~",
        "SELECT s_name FROM supplier WHERE s_acctbal < -~v~",
    ),
)
TOKENS = {
    "spark": {"minute": "timestampdiff(MINUTE, TIMESTAMP_NTZ '1990-01-01 00:00:00', CAST({0} AS TIMESTAMP_NTZ))", "weekday": "weekday({0})", "days": "datediff({0}, {1})", "repeat": "LATERAL VIEW explode(sequence(0, greatest({0}, 1) - 1)) r AS rep", "list": "LATERAL VIEW explode(sequence(0, {0} - 1)) s AS shape", "hex": "CAST(conv({0}, 16, 10) AS BIGINT)"},
    "duckdb": {"minute": "date_diff('minute', TIMESTAMP '1990-01-01 00:00:00', {0})", "weekday": "(isodow({0}) - 1)", "days": "CAST(({0}) - ({1}) AS INTEGER)", "repeat": ", (SELECT unnest(range(64)) AS rep) r", "list": ", (SELECT unnest(range({0})) AS shape) s", "hex": "CAST('0x' || {0} AS BIGINT)"},
}


def _quote(text: str) -> str:
    return "'" + text.replace("'", "''") + "'"


#: Placeholder -> SQL expression of its constant.
CONSTANTS = (("~u~", "CAST(u AS STRING)"), ("~k~", "CAST(k AS STRING)"), ("~v~", "CAST(v AS STRING)"), ("~e~", "CAST(e AS STRING)"), ("~d~", "CAST(k % 9 + 1 AS STRING)"), ("~tuples~", "repeat(', (2, 3)', CAST(k % 4 AS INTEGER))"))


def _filled(pattern: str) -> str:
    """SQL expression that fills the constants of a pattern."""
    for name, value in CONSTANTS:
        pattern = f"replace({pattern}, '{name}', {value})"
    return pattern


def _invocations(trace: str, t: dict[str, str]) -> tuple[str, int]:
    """(rows of func, f (its number), e, u, k, v, ts and m (repetitions); number of shapes)."""
    hour = "hour(ts)"
    week = t["weekday"].format("ts")
    if trace in ("cyclic", "raw"):
        m = f"""CASE event_type
          WHEN 'view' THEN CASE WHEN {hour} IN (7, 8, 9, 16, 17, 18) THEN 6 WHEN {hour} BETWEEN 6 AND 22 THEN 2 ELSE 0 END
          WHEN 'click' THEN CASE WHEN {hour} BETWEEN 19 AND 23 THEN 6 ELSE 0 END
          WHEN 'purchase' THEN CASE WHEN {hour} BETWEEN 10 AND 15 AND {week} < 5 THEN 5 ELSE 0 END
          WHEN 'signup' THEN CASE WHEN {hour} IN (0, 6, 12, 18) THEN 6 ELSE 0 END
          ELSE CASE WHEN {hour} BETWEEN 1 AND 4 THEN 6 ELSE 0 END END"""
        number = "CASE event_type " + " ".join(f"WHEN '{f}' THEN {i}" for i, f in enumerate(FUNCS)) + " END"
        return f"SELECT event_type AS func, {number} AS f, event_id AS e, user_id AS u, event_id % 100 AS k, event_id % 977 AS v, ts, {'1' if trace == 'raw' else m} AS m FROM events", 6
    if trace == "spiky":
        day = "CAST(o_orderdate AS DATE)"
        first, second, after = (f"make_date({y}, 12, {d})" for y, d in ((f"CAST(year({day}) AS INTEGER)", 1), (f"CAST(year({day}) AS INTEGER)", 15), (f"CAST(year({day}) + 1 AS INTEGER)", 1)))
        ahead = f"CASE WHEN {day} <= {first} THEN {t['days'].format(first, day)} WHEN {day} <= {second} THEN {t['days'].format(second, day)} ELSE {t['days'].format(after, day)} END"
        number = "CASE func " + " ".join(f"WHEN '{f}' THEN {i}" for i, f in enumerate(PRIORITIES)) + " END"
        m = "CASE WHEN func >= '4' THEN 1 WHEN d <= 6 THEN 3 + CAST(floor(24.0 / (1 + d)) AS INTEGER) WHEN d <= 13 THEN 3 WHEN d <= 20 THEN 2 ELSE 1 END"
        return f"SELECT func, {number} AS f, e, u, k, v, ts, {m} AS m FROM (SELECT o_orderpriority AS func, o_orderkey AS e, o_custkey AS u, o_orderkey % 100 AS k, CAST(floor(o_totalprice) AS BIGINT) AS v, o_orderdate AS ts, {ahead} AS d FROM orders) x", 6
    if trace == "evolving":
        day = "CAST(ts AS DATE)"
        number = "CASE func " + " ".join(f"WHEN '{f}' THEN {i}" for i, f in enumerate(GROUPS)) + " END"
        m = f"""CASE func WHEN 'AF' THEN CASE WHEN {week} < 5 THEN 3 ELSE 0 END
          WHEN 'AO' THEN CASE WHEN {week} >= 5 THEN 6 ELSE 0 END
          WHEN 'NF' THEN CASE WHEN day(ts) <= 8 THEN 5 ELSE 0 END
          WHEN 'NO' THEN CASE WHEN {week} IN (0, 3, 6) THEN 1 + CAST(floor({t['days'].format(day, "DATE '1995-01-01'")} / 500.0) AS INTEGER) ELSE 0 END
          WHEN 'RF' THEN CASE WHEN month(ts) % 2 = 0 THEN 4 ELSE 0 END
          ELSE CASE WHEN ts >= TIMESTAMP '1999-05-01 00:00:00' AND day(ts) >= 20 THEN 6 ELSE 0 END END"""
        return f"SELECT func, {number} AS f, e, u, k, v, ts, {m} AS m FROM (SELECT l_returnflag || l_linestatus AS func, l_orderkey * 8 + l_linenumber AS e, l_suppkey AS u, l_orderkey % 100 AS k, CAST(floor(l_extendedprice) AS BIGINT) AS v, l_shipdate AS ts FROM lineitem) x", 10
    raise ValueError(trace)


def _patterns(trace: str, many: int) -> list[tuple[int, int, str]]:
    """(function, shape, its statement with placeholders), functions first."""
    out = []
    for f in range(6 if trace == "evolving" else 5):
        for s in range(many):
            base = SHAPES[(f + s // 6) % 5][s % 6]
            tag = f" AND {'tag'}{f}{s} = 1" if trace == "evolving" and base.startswith("SELECT") and "WHERE" in base and not any(w in base for w in ("GROUP", "ORDER")) else ""
            out.append((f, s, base + tag))
    return out


def _pick(when: str, yes: str, no: str) -> str:
    return f"CASE WHEN {when} THEN {yes} ELSE {no} END"


def _simple(trace: str, many: int) -> list[int]:
    """f * 100 + shape of the statements whose condition is nothing but comparisons joined by AND."""
    return [f * 100 + k for f in range(6 if trace == "evolving" else 5) for k in range(many) if " WHERE " in (base := SHAPES[(f + k // 6) % 5][k % 6]) and not any(w in base for w in (" BY ", " BETWEEN ", " LIMIT "))]


def _emitted(trace: str) -> str:
    """SQL condition of the shapes that an invocation runs."""
    emitted = "(shape % 6 < 4 OR e % 4 < 3)"
    if trace == "evolving":
        emitted += " AND ts >= TIMESTAMP '1995-01-01 00:00:00' + CASE WHEN shape < 6 THEN INTERVAL '0' DAY WHEN shape = 6 THEN INTERVAL '180' DAY WHEN shape = 7 THEN INTERVAL '360' DAY ELSE INTERVAL '1580' DAY END"
        emitted += " AND NOT (f < 2 AND shape IN (4, 5) AND ts >= TIMESTAMP '2000-01-01 00:00:00')"
    return emitted


def log_sql(trace: str, dialect: str = "duckdb") -> str:
    """The log of a trace as a SELECT over the given tables."""
    t = TOKENS[dialect]
    rows, many = _invocations(trace, t)
    text = _filled("CASE " + " ".join(f"WHEN f = {f} AND shape = {s} THEN {_quote(x)}" for f, s, x in _patterns(trace, many)) + " END")
    # four spellings: as it is, upper case, other blanks, and with a stop and brackets around each comparison where a condition is
    # nothing but comparisons joined by AND; the text is named once, so the generated code stays small
    odd = f"e % 4 = 3 AND f * 100 + shape IN ({', '.join(map(str, _simple(trace, many)))})"
    noise = f"replace(replace(replace(s0, ' WHERE ', {_pick(odd, repr(' WHERE ('), repr(' WHERE '))}), ' AND ', {_pick(odd, repr(') AND ('), repr(' AND '))}), ' ', {_pick('e % 4 = 2', 'chr(10) || chr(9)', repr(' '))})"
    noise += f" || {_pick(odd, repr(') ;'), _pick('e % 4 = 3', repr(' ;'), repr('')))}"
    letters = "abcdefghijklmnopqrstuvwxyz"
    noise = f"translate({noise}, {_pick('e % 4 = 1', repr(letters), repr(''))}, {_pick('e % 4 = 1', repr(letters.upper()), repr(''))})"
    return f"""SELECT (e * 16 + shape) * 32 + rep AS query_id, {t['minute'].format('ts')} AS minute, func, CAST(shape AS INTEGER) AS shape, {noise} AS sql_text
FROM (SELECT *, {text} AS s0 FROM (SELECT * FROM (
  SELECT * FROM ({rows}) i {t['list'].format(many)}) a {t['repeat'].format('m')} WHERE rep < m AND {_emitted(trace)}) b) c"""


def _pieces(trace: str, many: int) -> list[tuple[list[str], list[int]]]:
    """What stands between the constants of each statement in each of the four spellings, and the numbers of its constants."""
    import re

    names, simple, out = [name for name, _ in CONSTANTS], set(_simple(trace, many)), []
    for spelling in range(4):
        for f, s, text in _patterns(trace, many):
            parts = re.split("(" + "|".join(names) + ")", text)
            words, odd = parts[::2], spelling == 3 and f * 100 + s in simple
            if odd:
                words = [w.replace(" WHERE ", " WHERE (").replace(" AND ", ") AND (") for w in words]
            if spelling == 1:
                words = [w.upper() for w in words]
            if spelling == 2:
                words = [w.replace(" ", "\n\t") for w in words]
            if spelling == 3:
                words[-1] += ") ;" if odd else " ;"
            out.append((words, [names.index(p) for p in parts[1::2]]))
    return out


def _folded_sql(trace: str) -> str:
    """The log for Spark before its repetitions are dealt: a row for each text of an invocation, ``copies`` says how often it is sent.

    The same statements as ``log_sql`` gives. What stands between the constants is looked up by spelling, function and shape, in
    place of a chain of conditions and replacements over each text; a text is made once for all of its repetitions.
    """
    t = TOKENS["spark"]
    rows, many = _invocations(trace, t)
    pieces = _pieces(trace, many)
    longest = max(len(kinds) for _, kinds in pieces)
    quote = lambda x: "'" + x.replace("\\", "\\\\").replace("'", "\\'").replace("\n", "\\n").replace("\t", "\\t") + "'"
    at = lambda values: f"element_at(array({', '.join(values)}), pattern)"
    blanks = _pick("e % 4 = 2", "'" + ",\\n\\t(2,\\n\\t3)" + "'", "', (2, 3)'")
    values = [v.replace("', (2, 3)'", blanks) for _, v in CONSTANTS]
    parts = []
    for i in range(longest + 1):
        parts.append(at([quote(words[i]) if i < len(words) else "''" for words, _ in pieces]))
        if i < longest:
            parts.append(f"CASE {at([str(kinds[i]) if i < len(kinds) else '-1' for _, kinds in pieces])} " + " ".join(f"WHEN {n} THEN {v}" for n, v in enumerate(values)) + " ELSE '' END")
    pattern = f"CAST(e % 4 * {len(pieces) // 4} + f * {many} + shape + 1 AS INTEGER)"
    return f"""SELECT e, func, CAST(shape AS INTEGER) AS shape, {t['minute'].format('ts')} AS minute, CAST(m AS INTEGER) AS copies, concat({', '.join(parts)}) AS sql_text
FROM (SELECT *, {pattern} AS pattern FROM (SELECT * FROM (
  SELECT * FROM (SELECT * FROM ({rows}) i WHERE m > 0) j {t['list'].format(many)}) a WHERE {_emitted(trace)}) b) c"""


def folded_log(spark: SparkSession, sf_dir: str, trace: str = "cyclic") -> DataFrame:
    """The log of a trace with repeated statements folded: e, func, shape, minute, copies, sql_text.

    An invocation that runs its statements several times sends the same texts in the same minute, so what counts
    statements reads one row with the number of ``copies`` in place of the copies.
    """
    table = {"cyclic": "events", "raw": "events", "spiky": "orders", "evolving": "lineitem"}[trace]
    rows = read(spark, sf_dir, table)
    if not even(rows, many := spark.sparkContext.defaultParallelism):
        rows = rows.repartition(many)  # a row group becomes millions of statements: spread its rows before they are made
    text = _folded_sql(trace).replace(f"FROM {table})", "FROM {" + table + "})").replace(f"FROM {table}) x", "FROM {" + table + "}) x")
    return spark.sql(text, **{table: rows})


def query_log(spark: SparkSession, sf_dir: str, trace: str = "cyclic") -> DataFrame:
    """The log of a trace as a DataFrame, a row for each statement."""
    dealt = folded_log(spark, sf_dir, trace).withColumn("rep", F.explode(F.sequence(F.lit(0), F.col("copies") - 1)))
    return dealt.select(((F.col("e") * 16 + F.col("shape")) * 32 + F.col("rep")).alias("query_id"), "minute", "func", "shape", "sql_text")


def minute_of(timestamp: str) -> int:
    """Minutes from 1990-01-01 to a date or timestamp given as text."""
    from datetime import datetime

    return int((datetime.fromisoformat(timestamp) - datetime(1990, 1, 1)).total_seconds() // 60)
