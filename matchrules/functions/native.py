"""Similarity functions made of built-in expressions, each in Spark and, where DuckDB can say it, in DuckDB's SQL.

A record side is a mapping of *views* of one attribute: the text, its gram and word sets (as hashes), word bags and sound
codes. Views are made once per record by ``views``; functions only combine two sides. All scores are thousandths by
``floor(1000 x + 0.5)``; a null side scores 0; two empty texts score 1000; an empty and another text 0.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Fixed value: what parts words, in the regular expressions of both engines.
NOT_WORD = r"[^\p{L}\p{N}]+"
Side = Callable[[str], Column]


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of a value that is worked out once, also where the body uses it in a lambda."""
    return F.element_at(F.transform(F.array(value), body), 1)


def _grams(text: Column, q: int) -> Column:
    """Runs of ``q`` characters, from an array of these: to cut one out of the text would go through all that stands before it."""

    def cut(chars: Column) -> Column:
        places = F.sequence(F.lit(0), F.greatest(F.size(chars) - q, F.lit(0)))
        many = F.transform(places, lambda i: F.concat(*[F.coalesce(F.get(chars, i + k), F.lit("")) for k in range(q)]))
        return F.when(F.get(chars, F.lit(0)) == "", F.array().cast("array<string>")).when(chars.isNotNull(), many)

    return let(F.split(F.lower(text), ""), cut)


def _words(text: Column) -> Column:
    return F.filter(F.split(F.lower(text), NOT_WORD), lambda w: w != "")


def _numbered(items: Column) -> Column:
    """Each item with its occurrence number, so that set overlap becomes bag overlap."""
    tag = lambda v: F.transform(v, lambda x, i: F.concat(x, F.lit("#"), F.size(F.filter(F.slice(v, 1, i + 1), lambda y: y == x)).cast("string")))
    return let(items, tag)


def _hashed(items: Column) -> Column:
    return F.transform(items, lambda x: F.xxhash64(x))


#: View name -> expression of the attribute's text.
VIEWS: dict[str, Callable[[Column], Column]] = {
    "text": lambda t: t,
    "g2": lambda t: F.array_distinct(_hashed(_grams(t, 2))),
    "g3": lambda t: F.array_distinct(_hashed(_grams(t, 3))),
    "token": lambda t: F.array_distinct(_hashed(_words(t))),
    "words": _words,
    "bag_token": lambda t: _hashed(_numbered(_words(t))),
    "bag_g3": lambda t: _hashed(_numbered(_grams(t, 3))),
    "sounds": lambda t: F.array_distinct(F.transform(_words(t), lambda w: F.soundex(w))),
}


def thousandths(x: Column, *sides: Column) -> Column:
    present = sides[0].isNotNull()
    for s in sides[1:]:
        present = present & s.isNotNull()
    return F.when(present, F.floor(x * 1000 + 0.5)).otherwise(0).cast("short")


def _ratio(top: Column, bottom: Column) -> Column:
    """top / bottom, and 1 where both sides are empty."""
    return F.when(bottom > 0, top / bottom).otherwise(F.lit(1.0))


def _sets(view: str, form: Callable[[Column, Column, Column], Column]) -> Callable[[Side, Side], Column]:
    def score(left: Side, right: Side) -> Column:
        a, b = left(view), right(view)
        both = F.size(F.array_intersect(a, b)).cast("double")
        x, y = F.size(a).cast("double"), F.size(b).cast("double")
        value = F.when((x == 0) & (y == 0), F.lit(1.0)).when((x == 0) | (y == 0), F.lit(0.0)).otherwise(form(both, x, y))
        return thousandths(value, a, b)

    return score


def _lev(a: Column, b: Column) -> Column:
    return F.lit(1.0) - _ratio_zero(F.levenshtein(a, b), F.greatest(F.length(a), F.length(b)))


def _ratio_zero(top: Column, bottom: Column) -> Column:
    return F.when(bottom > 0, top / bottom).otherwise(F.lit(0.0))


def _text(form: Callable[[Column, Column], Column]) -> Callable[[Side, Side], Column]:
    return lambda left, right: thousandths(form(left("text"), right("text")), left("text"), right("text"))


def _normal(t: Column) -> Column:
    return F.lower(F.trim(t))


def _monge_elkan(left: Side, right: Side) -> Column:
    a, b = left("words"), right("words")
    best = F.transform(a, lambda x: F.array_max(F.transform(b, lambda y: F.lit(1.0) - F.levenshtein(x, y) / F.greatest(F.length(x), F.length(y)))))
    total = F.aggregate(best, F.lit(0.0), lambda s, x: s + x)
    x, y = F.size(a), F.size(b)
    return thousandths(F.when((x == 0) & (y == 0), F.lit(1.0)).when((x == 0) | (y == 0), F.lit(0.0)).otherwise(total / x), a, b)


def _euclid(left: Side, right: Side) -> Column:
    a, b = left("words"), right("words")
    square = lambda v: F.aggregate(F.array_distinct(v), F.lit(0.0), lambda s, t: s + F.pow(F.size(F.filter(v, lambda y: y == t)).cast("double"), F.lit(2.0)))
    cross = F.aggregate(F.array_intersect(a, b), F.lit(0.0), lambda s, t: s + F.size(F.filter(a, lambda y: y == t)).cast("double") * F.size(F.filter(b, lambda y: y == t)).cast("double"))
    x, y = F.size(a).cast("double"), F.size(b).cast("double")
    far = F.sqrt(F.greatest(square(a) + square(b) - 2 * cross, F.lit(0.0)))
    return thousandths(F.when((x == 0) & (y == 0), F.lit(1.0)).when((x == 0) | (y == 0), F.lit(0.0)).otherwise(1 - far / F.sqrt(x * x + y * y)), a, b)


def _guard(left: Side, right: Side) -> Column:
    return F.when(left("text").isNotNull() & right("text").isNotNull(), 1000).otherwise(0).cast("short")


# --- the same in DuckDB's SQL; a, b are SQL expressions of the texts ---


def _q_grams(t: str, q: int) -> str:
    return f"(CASE WHEN length({t}) = 0 THEN CAST([] AS VARCHAR[]) ELSE list_transform(generate_series(1, greatest(length({t}) - {q - 1}, 1)), lambda i: substring(lower({t}), i, {q})) END)"


def _q_words(t: str) -> str:
    return f"list_filter(regexp_split_to_array(lower({t}), '{NOT_WORD}'), lambda w: w <> '')"


def _q_numbered(items: str) -> str:
    return f"list_transform({items}, lambda x, i: x || '#' || CAST(len(list_filter(({items})[1:i], lambda y: y = x)) AS VARCHAR))"


def _q_soundex(t: str) -> str:
    """As Spark's: the first letter and three digits; h and w between equal digits don't part them, other letters and signs do."""
    rest = f"translate(regexp_replace(upper(substring({t}, 2)), '[^A-Z]', 'A', 'g'), 'AEIOUYBFPVCGJKQSXZDTLMNRHW', '000000111122222222334556')"
    code = f"translate(upper({t}[1]), 'AEIOUYBFPVCGJKQSXZDTLMNRHW', '00000011112222222233455677') || {rest}"
    for digit in "123456":
        code = f"regexp_replace({code}, '{digit}+', '{digit}', 'g')"
    return f"(CASE WHEN regexp_matches({t}, '^[A-Za-z]') THEN upper({t}[1]) || rpad(left(replace(substring({code}, 2), '0', ''), 3), 3, '0') ELSE {t} END)"


def _q_soundex_score(a: str, b: str) -> str:
    x, y = _q_soundex(a), _q_soundex(b)
    return _q_thousandths(f"1.0::DOUBLE - CAST(levenshtein({x}, {y}) AS DOUBLE) / greatest(length({x}), length({y}), 1)", a, b)


def _q_words_score(form: str) -> Callable[[str, str], str]:
    """Scores of two word lists, x and y in ``form``."""

    def sql(a: str, b: str) -> str:
        x, y = _q_words(a), _q_words(b)
        return _q_thousandths(f"CASE WHEN len({x}) = 0 AND len({y}) = 0 THEN 1.0 WHEN len({x}) = 0 OR len({y}) = 0 THEN 0.0 ELSE {form.format(x=x, y=y)} END", a, b)

    return sql


def _q_times(items: str, words: str) -> str:
    """How often each of ``items`` stands in ``words``, as a list."""
    return f"list_transform({items}, lambda t: CAST(len(list_filter({words}, lambda u: u = t)) AS DOUBLE))"


_Q_MONGE_ELKAN = "list_avg(list_transform({x}, lambda p: list_max(list_transform({y}, lambda q: 1.0::DOUBLE - CAST(levenshtein(p, q) AS DOUBLE) / greatest(length(p), length(q))))))"
_Q_EUCLID = (
    "1 - sqrt(greatest(list_sum(list_transform(" + _q_times("list_distinct({x})", "{x}") + ", lambda n: n * n)) + list_sum(list_transform(" + _q_times("list_distinct({y})", "{y}") + ", lambda n: n * n))"
    " - 2 * coalesce(list_sum(list_transform(list_intersect({x}, {y}), lambda t: CAST(len(list_filter({x}, lambda u: u = t)) AS DOUBLE) * len(list_filter({y}, lambda u: u = t)))), 0), 0))"
    " / sqrt(CAST(len({x}) AS DOUBLE) * len({x}) + CAST(len({y}) AS DOUBLE) * len({y}))"
)


def _q_jaro(a: str, b: str) -> str:
    return f"(CASE WHEN length({a}) = 0 OR length({b}) = 0 THEN CAST({a} = {b} AS INT)::DOUBLE ELSE jaro_similarity({a}, {b}) END)"


def _q_winkler(a: str, b: str) -> str:
    same = " + ".join(f"CAST(length({a}) >= {k} AND length({b}) >= {k} AND left({a}, {k}) = left({b}, {k}) AS INT)" for k in range(1, 5))
    return f"{_q_jaro(a, b)} + 0.1::DOUBLE * ({same}) * (1 - {_q_jaro(a, b)})"


#: DuckDB's text of those Python functions that it can say: unit-cost global alignment is the edit distance.
ALIGNMENT_SQL: dict[str, Callable[[str, str], str]] = {
    "needleman_wunsch": lambda a, b: _q_thousandths(_q_lev(a, b), a, b),
    "jaro": lambda a, b: _q_thousandths(_q_jaro(a, b), a, b),
    "jaro_winkler": lambda a, b: _q_thousandths(_q_winkler(a, b), a, b),
}
_Q_VIEW = {
    "sounds": lambda t: f"list_distinct(list_transform({_q_words(t)}, lambda w: {_q_soundex('w')}))",
    "g2": lambda t: f"list_distinct({_q_grams(t, 2)})", "g3": lambda t: f"list_distinct({_q_grams(t, 3)})", "token": lambda t: f"list_distinct({_q_words(t)})",
    "bag_token": lambda t: _q_numbered(_q_words(t)), "bag_g3": lambda t: _q_numbered(_q_grams(t, 3)),
}


def _q_thousandths(value: str, a: str, b: str) -> str:
    return f"CAST(CASE WHEN {a} IS NULL OR {b} IS NULL THEN 0 ELSE floor(({value}) * 1000 + 0.5) END AS SMALLINT)"


def _q_sets(view: str, form: str) -> Callable[[str, str], str]:
    def sql(a: str, b: str) -> str:
        x, y = _Q_VIEW[view](a), _Q_VIEW[view](b)
        size = lambda s: f"CAST(len({s}) AS DOUBLE)"
        value = form.format(i=size(f"list_intersect({x}, {y})"), x=size(x), y=size(y))
        return _q_thousandths(f"CASE WHEN len({x}) = 0 AND len({y}) = 0 THEN 1.0 WHEN len({x}) = 0 OR len({y}) = 0 THEN 0.0 ELSE {value} END", a, b)

    return sql


def _q_lev(a: str, b: str) -> str:
    return f"CASE WHEN greatest(length({a}), length({b})) = 0 THEN 1.0::DOUBLE ELSE 1.0::DOUBLE - CAST(levenshtein({a}, {b}) AS DOUBLE) / greatest(length({a}), length({b})) END"


@dataclass(frozen=True)
class Native:
    """A similarity function of built-in expressions; ``views`` are what it needs of each side, ``cost`` its relative price.

    ``jaccard_bound`` maps a least value of the function to the least Jaccard of the view's sets that it implies, by which
    pairs are hashed or joined; functions without one can't be."""

    name: str
    views: tuple[str, ...]
    score: Callable[[Side, Side], Column]
    sql: Callable[[str, str], str] | None
    cost: float = 1.0
    jaccard_bound: Callable[[float], float] | None = None


def _as_is(x: float) -> float:
    return x


def _twice(x: float) -> float:
    """Dice d is 2J / (1 + J). The share m of the larger set: the overlap is at least m of it and the union at most (2 - m) of it."""
    return max(x, 0.0) / (2 - x)


def _square(x: float) -> float:
    """With a smaller set of t times the larger one's size, cosine c needs t >= c squared; the Jaccard is least there."""
    return max(x, 0.0) ** 2 - 1e-9


_BOUNDS = {"jaccard": _as_is, "dice": _twice, "cosine": _square}
_FORMS = {
    "jaccard": (lambda i, x, y: i / (x + y - i), "{i} / ({x} + {y} - {i})"),
    "overlap": (lambda i, x, y: i / F.least(x, y), "{i} / least({x}, {y})"),
    "cosine": (lambda i, x, y: i / F.sqrt(x * y), "{i} / sqrt({x} * {y})"),
    "dice": (lambda i, x, y: 2 * i / (x + y), "2 * {i} / ({x} + {y})"),
}
_SET_FUNCTIONS = tuple(
    Native(f"{form}_{view}", (view,), _sets(view, made), _q_sets(view, text), 3.0, _BOUNDS.get(form))
    for form, (made, text) in _FORMS.items() for view in ("g2", "g3", "token")
)
_BLOCK = (lambda i, x, y: 2 * i / (x + y), "2 * {i} / ({x} + {y})")  # 1 - L1 distance over the total
NATIVE: tuple[Native, ...] = (
    Native("equal", ("text",), _text(lambda a, b: (a == b).cast("double")), lambda a, b: _q_thousandths(f"CASE WHEN {a} = {b} THEN 1.0 ELSE 0.0 END", a, b), 1.0, lambda x: 1.0),
    Native("levenshtein", ("text",), _text(_lev), lambda a, b: _q_thousandths(_q_lev(a, b), a, b), 4.0),
    Native("edit_distance", ("text",), _text(lambda a, b: _lev(_normal(a), _normal(b))), lambda a, b: _q_thousandths(_q_lev(f"lower(trim({a}))", f"lower(trim({b}))"), a, b), 4.0),
    *_SET_FUNCTIONS,
    Native("matching_coefficient", ("token",), _sets("token", lambda i, x, y: i / F.greatest(x, y)), _q_sets("token", "{i} / greatest({x}, {y})"), 3.0, _twice),
    Native("block_token", ("bag_token",), _sets("bag_token", _BLOCK[0]), _q_sets("bag_token", _BLOCK[1]), 4.0, _twice),
    Native("block_g3", ("bag_g3",), _sets("bag_g3", _BLOCK[0]), _q_sets("bag_g3", _BLOCK[1]), 4.0, _twice),
    Native("euclid_token", ("words",), _euclid, _q_words_score(_Q_EUCLID), 6.0),
    Native("monge_elkan", ("words",), _monge_elkan, _q_words_score(_Q_MONGE_ELKAN), 10.0),
    Native("soundex", ("text",), _text(lambda a, b: F.lit(1.0) - F.levenshtein(F.soundex(a), F.soundex(b)) / F.greatest(F.length(F.soundex(a)), F.length(F.soundex(b)), F.lit(1))), _q_soundex_score, 4.0),
    Native("matching_soundex", ("sounds",), _sets("sounds", lambda i, x, y: i / F.greatest(x, y)), _q_sets("sounds", "{i} / greatest({x}, {y})"), 4.0, _twice),
    Native("mean_length", ("text",), _text(lambda a, b: (F.length(a) + F.length(b)) / (F.length(a) + F.length(b) + 20)), lambda a, b: _q_thousandths(f"CAST(length({a}) + length({b}) AS DOUBLE) / (length({a}) + length({b}) + 20)", a, b), 1.0),
    Native("length_ratio", ("text",), _text(lambda a, b: _ratio(F.least(F.length(a), F.length(b)), F.greatest(F.length(a), F.length(b)))), lambda a, b: _q_thousandths(f"CASE WHEN greatest(length({a}), length({b})) = 0 THEN 1.0::DOUBLE ELSE CAST(least(length({a}), length({b})) AS DOUBLE) / greatest(length({a}), length({b})) END", a, b), 1.0),
    Native("no_nulls", ("text",), _guard, lambda a, b: f"CAST(CASE WHEN {a} IS NULL OR {b} IS NULL THEN 0 ELSE 1000 END AS SMALLINT)", 0.5),
)
