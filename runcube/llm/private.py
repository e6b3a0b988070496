"""Personal data: fixed patterns as seeds, and contexts learned from them, with DataFrame functions only.

Seeds are e-mail addresses, IP numbers, cards and phones, found by pattern, the
base, and credentials: tokens of a public key format, or assigned to a word such
as token or password. A token with a digit, an at sign or an equals sign is an
instance. It stands in up to four lexical patterns: the two words before it and
the words on either side, each with its class (mail, hexadecimal, other, or a
number by its digits), the name it is assigned to, and its shape. A token
that has the form of the base and fails its check is a counter-example.

Patterns and instances score each other. A pattern's score is the sum of its
instances' scores over their number and one more; it is sure with at least
``SEEDS`` different accepted values and a score of ``SURE``. An instance has the
score of its best sure pattern, seeds have one, counter-examples none. What a
sure pattern finds counts in the next round, until a round accepts nothing new.
Tokens in a sure pattern become ``context`` spans.

The spans of a text are found inside its row, in time proportional to its length:
places are running sums over the gaps between matches. What is shuffled is the
graph of (pattern, value) pairs, summed before the shuffle, and for each row with
candidates its few spans; no text is. The joins of the graph are dealt by pattern
or value and ``SALT`` remainders of the other, so none is all in one task.

Rows: a null text is an empty one. A very long text is one row like any other.
Ties: a span that several sure patterns find is one span. Repeated rows get
equal results and count once in the graph; an empty table gives an empty result.
Only doc_id and text are read, whatever else is there.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from runcube.llm.common import Scratch, let, running, table

SURE, SEEDS, SALT = 0.6, 3, 16
KINDS = ("email", "ip", "card", "phone")
SPAN = "array<struct<kind:string,a:int,b:int>>"
HIT = "struct<a:int,m:string,i:int,j:int>"

#: The base patterns, in forms that try no place twice: a match starts where its
#: first character's run starts or where the match before ended. Cards are sought
#: where separators that join no two digits are blotted out, length unchanged.
EMAIL = r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]++)++"
IP = r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++"
CARD = r"[0-9][0-9 -]*+"
PHONE = r"\+[0-9][ ().0-9-]+[0-9]"
BLOT_DASH, BLOT_BLANK = r"(?<![0-9])-|-(?![0-9])", r"(?<![0-9]) | (?![0-9])"
BLANK = r"\x20\x09-\x0D"
GAP = rf"[{BLANK}\x01]+"
TOKEN = rf"(?<![^{BLANK}])[^{BLANK}0-9@=]*+[0-9@=][^{BLANK}]*+"
EDGE = r"""\"\'.,;:!?()\[\]<>{}#*$%&|`"""
#: Public key formats, and names to which credentials are assigned.
FORMATS = r"^(?:(?:AKIA|ASIA)[0-9A-Z]{16}|gh[pousr]_[A-Za-z0-9]{36,}|xox[abprs]-[A-Za-z0-9-]{10,}|AIza[A-Za-z0-9_-]{35}|eyJ[A-Za-z0-9_-]+\.eyJ[A-Za-z0-9_.-]+)$"
NAMES = r"(?:^|[^a-z])(?:password|passwd|pwd|secret|token|api[_-]?key|access[_-]?key)[\"']?[ ]?[=:][ ]?[\"']?$"


def _raw(x: str) -> str:
    return "'" + x.replace("\\", "\\\\").replace("'", "\\'") + "'"


def _found(text: str, pattern: str) -> str:
    """SQL: array of HIT, a pattern's matches in a text: place in code points, the match, and the numbers of the
    blank-separated words in which it starts and ends. The gaps between matches give the places."""
    p, gap = _raw(pattern), _raw(GAP)
    bound = f"named_struct('gap', split({text}, {p}, -1), 'hit', regexp_extract_all({text}, {p}, 0))"
    items = f"""transform(x.hit, (h, k) -> named_struct('g', length(x.gap[k]), 'gi', regexp_count(x.gap[k], {gap}), 'm', h, 'hi', regexp_count(h, {gap})))"""
    step = "named_struct('at', s.at + z.g + length(z.m), 'i', s.i + z.gi + z.hi)"
    emit = "named_struct('a', s.at + z.g, 'm', z.m, 'i', s.i + z.gi, 'j', s.i + z.gi + z.hi)"
    return let("x", bound, let("found", items, running("found", "named_struct('at', 0, 'i', 0)", step, emit, HIT)))


def _places(text: str, pattern: str, check: str, kind: str) -> str:
    return f"transform(filter({_found(text, pattern)}, s -> {check}), s -> named_struct('kind', '{kind}', 'a', s.a, 'b', s.a + length(s.m), 'm', s.m, 'i', s.i, 'j', s.j))"


def _digits(m: str) -> str:
    return f"regexp_replace({m}, '[^0-9]', '')"


def _luhn(m: str) -> str:
    d = f"{_digits(m)}"
    return f"""aggregate(transform(array({d}), d -> aggregate(sequence(1, length(d)), 0, (t, i) -> t +
    if(i % 2 = 1, int(substr(d, -i, 1)), int(substr('0246813579', int(substr(d, -i, 1)) + 1, 1))))), 0, (t, z) -> t + z) % 10 = 0"""


def _check(kind: str, m: str) -> str:
    n = f"length({_digits(m)})"
    return {
        "email": "true",
        "ip": rf"forall(split({m}, '\\.'), v -> length(ltrim('0', v)) <= 3 and int(concat('0', substr(ltrim('0', v), 1, 3))) <= 255)",
        "card": f"{n} between 16 and 19 and if({n} between 16 and 19, {_luhn(m)}, false)",
        "phone": f"{n} between 8 and 15",
    }[kind]


def _base(text: str) -> str:
    """SQL: the base spans of a text, by kind and place."""
    none = f"cast(array() as array<struct<kind:string,a:int,b:int,m:string,i:int,j:int>>)"
    blotted = f"regexp_replace(regexp_replace({text}, {_raw(BLOT_DASH)}, 'x'), {_raw(BLOT_BLANK)}, char(1))"
    parts = [
        ("email", f"contains({text}, '@')", text, EMAIL), ("ip", rf"{text} rlike '[0-9]\\.[0-9]'", text, IP),
        ("card", rf"{text} rlike '[0-9](?:[ -]?[0-9]){{15}}'", blotted, CARD), ("phone", rf"{text} rlike '\\+[0-9]'", text, PHONE),
    ]
    return "concat(" + ", ".join(
        f"if({gate}, {let('u', source, _places('u', pattern, _check(kind, 's.m'), kind))}, {none})" for kind, gate, source, pattern in parts) + ")"


def _plain(word: str) -> str:
    """A word of a pattern: lower-cased, digits as 0."""
    return f"regexp_replace(lower({word}), '[0-9]', '0')"


_HEX = "v rlike '^(?=[0-9]*[a-f])(?=[a-f]*[0-9])[0-9a-f]{8,}$'"
_KIND = rf"""case when contains(v, '@') then 'mail' when {_HEX} then 'hex' when v rlike '^[0-9 ().+-]+$' then
    {let('n', "length(regexp_replace(v, '[^0-9]', ''))", "concat('number ', if(n < 4, 1, if(n < 7, 4, if(n < 13, 7, 13))))")} else 'other' end"""
_SHAPE = f"""case when {_HEX} then concat('hex ', length(v)) when v rlike '^(?=[0-9]*[A-Z])(?=[A-Z]*[0-9])[A-Z0-9]{{8,}}$' then concat(substr(v, 1, 4), ' upper ', length(v))
    else regexp_replace(regexp_replace(regexp_replace(v, '[0-9]', '0'), '[a-z]', 'a'), '[A-Z]', 'A') end"""


def _patterns(v: str, i: str, j: str, name: str) -> str:
    """SQL over the words w: the patterns of a value that stands in words i to j, assigned to a name ('': none)."""
    before = f"{i} >= 2 and w[{i} - 2] <> ''"
    around = f"{i} >= 1 and w[{i} - 1] <> '' and {j} + 1 < size(w) and w[{j} + 1] <> ''"
    made = f"""array(
        if({before}, concat('before: ', {_plain(f'w[{i} - 2]')}, ' ', {_plain(f'w[{i} - 1]')}, ' _ ', kind), null),
        if({around}, concat('around: ', {_plain(f'w[{i} - 1]')}, ' _ ', {_plain(f'w[{j} + 1]')}, ' ', kind), null),
        if({name} <> '', concat('name: ', {_plain(name)}), null), concat('shape: ', {_SHAPE}))"""
    return let("v", v, let("kind", _KIND, f"filter({made}, p -> p is not null)"))


def _candidates() -> str:
    """SQL over t, w and base: tokens clear of the base, with their patterns, whether they are seeds, and whether they fail a check."""
    edge = f"[{EDGE}]"
    token = "struct<i:int,c:int,j:int,a:int,m:string>"
    both = f"""array_sort(concat(transform(base, y -> named_struct('i', y.i, 'c', 0, 'j', y.j, 'a', y.a, 'm', '')),
        transform({_found('t', TOKEN)}, y -> named_struct('i', y.i, 'c', 1, 'j', y.j, 'a', y.a, 'm', y.m))))"""
    clear = running("every", "-1", "if(z.c = 0, greatest(s, z.j), s)", "if(z.c = 1 and z.i > s, z, null)", token)
    tokens = f"filter({let('every', both, clear)}, z -> z is not null)"
    lead = f"regexp_extract(k.m, {_raw(f'^(?:[^=]*=)?{edge}*')}, 0)"
    cut = let("lead", lead, f"named_struct('i', k.i, 'a', k.a + length(lead), 'lead', lead, 'v', regexp_replace(substr(k.m, length(lead) + 1), {_raw(f'{edge}+$')}, ''))")
    cut = f"filter(transform({tokens}, k -> {cut}), k -> k.v rlike '[0-9@]')"
    said = "lower(concat(if(k.i >= 2, w[k.i - 2], ''), ' ', if(k.i >= 1, w[k.i - 1], ''), ' ', k.lead))"
    seed = f"(k.v rlike {_raw(FORMATS)} or (length(k.v) >= 8 and {said} rlike {_raw(NAMES)}))"
    fails = " or ".join(f"(k.v rlike {_raw(form)} and not ({_check(kind, 'k.v')}))" for kind, form in (("card", "^[0-9][0-9-]{14,}[0-9]$"), ("ip", f"^{IP}$"), ("phone", r"^\+[0-9][().0-9-]+[0-9]$")))
    name = "if(contains(k.lead, '='), k.lead, '')"
    return f"""transform({cut}, k -> named_struct('a', k.a, 'b', k.a + length(k.v), 'v', lower(k.v), 'seed', {seed}, 'bad', {fails},
        'ps', {_patterns('k.v', 'k.i', 'k.i', name)}))"""


def spans(docs: DataFrame) -> DataFrame:
    """doc_id, base, seeds and cands: the values of base spans and of candidate tokens with their patterns.

    A text is looked at closely only if it has a digit or an at sign.
    """
    seeds = f"transform(base, k -> named_struct('v', lower(k.m), 'seed', true, 'bad', false, 'ps', {_patterns('k.m', 'k.i', 'k.j', repr(''))}))"
    thin = "transform(base, k -> named_struct('kind', k.kind, 'a', k.a, 'b', k.b))"
    all_ = let("w", f"split(t, {_raw(f'[{BLANK}]+')}, -1)", let("base", _base("t"), f"named_struct('base', {thin}, 'seeds', {seeds}, 'cands', {_candidates()})"))
    out = docs.select("doc_id", F.expr(f"if(text rlike '[0-9@]', {let('t', 'text', all_)}, null)").alias("x"))
    return out.select("doc_id", F.expr(f"coalesce(x.base, cast(array() as {SPAN}))").alias("base"), "x.seeds", "x.cands")


def _met(many: DataFrame, few: DataFrame, key: str, other: str, how: str = "inner") -> DataFrame:
    """Join on a key that many rows of ``many`` may have: dealt by ``SALT`` remainders as well."""
    salt = F.pmod(F.xxhash64(other), F.lit(SALT)).cast("int")
    few = few.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALT - 1))))
    return many.withColumn("salt", salt).join(few, [key, "salt"], how).drop("salt")


def patterns(rows: DataFrame, scratch: Scratch) -> DataFrame:
    """(p, score): the sure patterns of the graph of all rows."""
    flat = rows.select(F.inline("seeds")).union(rows.select(F.inline(F.transform("cands", lambda k: F.struct(k["v"], k["seed"], k["bad"], k["ps"])))))
    edge = flat.select("v", "seed", "bad", F.explode("ps").alias("p")).groupBy("p", "v").agg(
        F.max(F.col("seed").cast("int")).alias("seed"), F.max(F.col("bad").cast("int")).alias("bad"))
    edge = scratch.write(edge, "all_edges")
    can = edge.groupBy("p").agg(F.count("*").alias("n")).where(F.col("n") >= SEEDS).select("p")  # others are never sure
    edge = scratch.write(_met(edge, can, "p", "v").withColumn("own", F.when(F.col("seed") == 1, 1.0).otherwise(0.0)), "edges")
    known, before, turn = None, None, 0
    while True:
        now = edge.withColumn("s", F.col("own")) if known is None else _met(edge, known, "v", "p", "left").withColumn(
            "s", F.greatest("own", F.coalesce("given", F.lit(0.0))))
        score = now.groupBy("p").agg((F.sum("s") / (F.count("*") + 1)).alias("score"), F.sum((F.col("s") > 0).cast("int")).alias("met"))
        turn += 1
        sure = scratch.write(score.where((F.col("score") >= SURE) & (F.col("met") >= SEEDS)).select("p", "score"), f"sure{turn}")
        found = _met(edge.where("seed = 0 and bad = 0").select("p", "v"), sure, "p", "v").groupBy("v").agg(F.max("score").alias("given"))
        if known is not None:  # what was accepted stays so, at the score it had
            found = found.join(known.withColumnRenamed("given", "had"), "v", "full").select("v", F.coalesce("had", "given").alias("given"))
        known = scratch.write(found, f"known{turn}")
        n = known.count()
        if n == before or not n:
            return sure
        before = n


def extract(docs: DataFrame) -> DataFrame:
    """doc_id, base and all: arrays of (kind, a, b) in code points, by kind and place."""
    scratch = Scratch(docs.sparkSession, "private")
    rows = spans(docs).withColumn("row_no", F.monotonically_increasing_id())
    rows = scratch.write(rows, "rows")
    sure = patterns(rows, scratch)
    asked = rows.where("size(cands) > 0").select("row_no", F.inline("cands")).where("not bad").select("row_no", "a", "b", F.explode("ps").alias("p"))
    more = _met(asked, sure.select("p"), "p", "row_no").groupBy("row_no").agg(
        F.sort_array(F.collect_set(F.struct(F.lit("context").alias("kind"), "a", "b"))).alias("more"))
    out = rows.select("row_no", "doc_id", "base").join(more, "row_no", "left")
    return out.select("doc_id", "base", F.expr(f"concat(base, coalesce(more, cast(array() as {SPAN})))").alias("all"))


def op9_private(spark: SparkSession, sf_dir: str) -> DataFrame:
    text = "array_join(transform({}, s -> concat(s.kind, ':', s.a, ':', s.b)), ',')"
    count = [F.expr(f"size(filter(base, s -> s.kind = '{k}'))").cast("long").alias(f"n_{k}") for k in KINDS]
    return extract(table(spark, sf_dir, "documents")).select(
        "doc_id", *count, F.expr("size(filter(all, s -> s.kind = 'context'))").cast("long").alias("n_context"), F.sha2(F.expr(text.format("base")), 256).alias("base_sha256"), F.expr(text.format("all")).alias("spans"))
