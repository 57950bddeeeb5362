"""Statements to templates: constants cut out, formatting made uniform.

A chain of regular expressions that Java and RE2 read alike, so the same list gives a
Spark column (inside whole-stage code) and the DuckDB twin. No Python runs per row.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

NUMBER = r"(0x[0-9a-f]+|[0-9]+\.?[0-9]*(e[-+]?[0-9]+)?|\.[0-9]+(e[-+]?[0-9]+)?)\b"
#: (pattern, replacement with \1 for groups), applied in turn to the lower-cased statement.
CONSTANTS = (
    (r"--[^\n]*", " "),
    (r"/\*[^*]*\*+([^/*][^*]*\*+)*/", " "),
    (r"'([^']|'')*'", "?"),
    (r"([=<>(,]\s*|\b(and|or|between|limit|then|else|when|values|set|like)\s+)[-+]\s*" + NUMBER, r"\1?"),
    (r"(^|[^a-z0-9_?.])" + NUMBER, r"\1?"),
    (r"([=<>(,]\s*)(true|false|null)\b", r"\1?"),
)
SPACING = ((r"\s+", " "), (r" ?([(),;=<>]) ?", r"\1"), (r"[; ]+$", ""), (r"^ +", ""))
LISTS = ((r"\bin\(\?(,\?)*\)", "in(?)"),)
BATCHES = ((r"(\bvalues)(\(\?(,\?)*\))(,\(\?(,\?)*\))+", r"\1\2"),)
#: A comparison without brackets of its own but those of an IN list, and several joined by one word.
ATOM = r"[a-z0-9_.]+(?: not)?(?:[=<>]+[a-z0-9_.?]+| like \?| between \? and \?| ?in\(\?\)| is(?: not)? null)"
#: Brackets that change nothing: around one comparison (twice, for brackets in brackets), around all of a condition, around
#: comparisons joined by AND that stand beside others joined by AND.
BRACKETS = (
    *(((r"\(\s*(" + ATOM + r")\s*\)", r" \1 "),) * 2),
    (r"\s+", " "),
    (r" ?([(),;=<>]) ?", r"\1"),
    (r"\b(where|and|or|on|having) ?\(\(([^()]*)\)\)", r"\1(\2)"),
    (r"\b(where|on|having)\(((?:[^()]|in\(\?\))*)\)( group by| order by| limit|$)", r"\1 \2\3"),
    (r"\b(where|and) ?\((" + ATOM + r"(?: and " + ATOM + r")+)\)( ?and| group by| order by| limit|$)", r"\1 \2 \3"),
    (r"\s+", " "),
    (r" ?([(),;=<>]) ?", r"\1"),
    (r"\)(and|or)\b", r") \1"),
    (r"\b(and|or|where)\(", r"\1 ("),
    (r" +$", ""),
)
LITERAL = r"'(?:[^']|'')*'|\b(?:0[xX][0-9a-fA-F]+|[0-9]+\.?[0-9]*(?:[eE][-+]?[0-9]+)?)\b"
#: What ``bare`` makes equal.
STRING, PLAIN = "'[^']*'", r"[0-9](?<=[\s=<>(,*/+-][0-9])(?<![a-z0-9_?.][+-][0-9])[0-9]*+(?:\.[0-9]++)?+(?:e[-+]?[0-9]++)?+(?=[\s,;)=<>+*/-]|$)"
CHAIN = CONSTANTS + SPACING + LISTS + BRACKETS + BATCHES


def _column(text: Column, steps) -> Column:
    for pattern, new in steps:
        text = F.regexp_replace(text, pattern, new.replace("\\", "$"))
    return text


def _sql(text: str, steps) -> str:
    for pattern, new in steps:
        text = "regexp_replace({}, '{}', '{}', 'g')".format(text, pattern.replace("'", "''"), new)
    return text


def bare(text: Column) -> Column:
    """The lower-cased statement with its plain constants made equal, so that few texts are left whose ``template`` is that of the statement.

    Comments become a blank, as in the chain; strings become empty ones; a number becomes 0 where a blank, comma, bracket, operator or
    sign (not of an exponent) stands before it, and one of these, a stop or the end behind it: there every step of the chain reads all numbers alike.
    """
    low = F.lower(text)
    said = F.when(F.contains(low, F.lit("--")) | F.contains(low, F.lit("/*")), _column(low, CONSTANTS[:2])).otherwise(low)
    short = F.when(F.contains(said, F.lit("'")), F.regexp_replace(said, STRING, "''")).otherwise(said)
    return F.regexp_replace(short, PLAIN, "0")


def cut_constants(text: Column) -> Column:
    """Constants of WHERE, SET and VALUES replaced by ``?``; a sign belongs to a constant only behind an operator."""
    return _column(F.lower(text), CONSTANTS)


def template(text: Column) -> Column:
    """The template of a statement: constants, spacing, case, IN lists and batched rows made uniform. Null stays null."""
    return _column(F.lower(text), CHAIN)


def template_sql(text: str) -> str:
    return _sql(f"lower({text})", CHAIN)


def template_id(text: Column) -> Column:
    return F.md5(template(text))


def literals(text: Column) -> Column:
    """Constants of a statement in order, as written (without signs)."""
    return F.regexp_extract_all(text, F.lit(LITERAL), F.lit(0))


def literals_sql(text: str) -> str:
    return "regexp_extract_all({}, '{}')".format(text, LITERAL.replace("'", "''"))


def kind(text: Column) -> Column:
    """Where the constants of a statement stand: set, values or where."""
    verb = F.regexp_extract(F.upper(text), r"^\s*([A-Z]+)", 1)
    return F.when(verb == "UPDATE", "set").when(verb == "INSERT", "values").otherwise("where")


def statement_type(text: Column) -> Column:
    return F.regexp_extract(F.upper(text), r"^\s*([A-Z]+)", 1)


def statement_type_sql(text: str) -> str:
    return rf"regexp_extract(upper({text}), '^\s*([A-Z]+)', 1)"


def tuples(text: Column) -> Column:
    """Rows of an INSERT (0 for other statements): parenthesised groups behind VALUES."""
    flat = _column(F.lower(text), CONSTANTS + SPACING)
    groups = F.regexp_extract_all(F.regexp_extract(flat, r"\bvalues(.*)$", 1), F.lit(r"\([^()]*\)"), F.lit(0))
    return F.when(statement_type(text) == "INSERT", F.size(groups)).otherwise(0).cast("int")


def tuples_sql(text: str) -> str:
    flat = _sql(f"lower({text})", CONSTANTS + SPACING)
    return rf"CASE WHEN {statement_type_sql(text)} = 'INSERT' THEN len(regexp_extract_all(regexp_extract({flat}, '\bvalues(.*)$', 1), '\([^()]*\)')) ELSE 0 END::INTEGER"
