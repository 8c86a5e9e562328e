"""Licence scan by sentence rules, in DataFrame functions only.

A text is folded to letters, digits, single spaces and the marks of its breaks, and known licence sentences are found in
it. A sentence begins and ends at a full stop, a line end or an end of the text, and goes on over single line ends, whatever
comment marks begin the lines, but not over blank lines; where a known sentence ends in a colon, semicolon or URL within a line, another may
follow at once. Of known sentences that begin at one place the longest counts. A document's sequence of identifiers
is then matched against ordered rules, longest first; a rule's identifiers must follow one another with no
other known sentence between them (unknown ones may stand between, up to the end of the text).

Everything happens within a row: no shuffle, no explode, nothing that grows with the input is sent anywhere.

Edge cases: null and empty texts have no sentence and no licence (empty strings); repeated rows give repeated results;
texts are scanned whole; ``n_sentences`` counts the parts between full stops and line ends, so a wrapped sentence counts once a line; of rules that match at overlapping places all are reported, by rule order; other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table
from .licence_texts import compiled

#: Sentences, numbered from 1, and rules, longest first, of the table of public texts.
SENTENCES, RULES = compiled()
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def sentences(text: Column) -> Column:
    """The folded, nonempty sentences of a text, in order."""
    marked = F.regexp_replace(F.coalesce(text, F.lit("")), r"([.!?])[ \t\r\n\f]+", "$1\n")
    folded = F.transform(F.split(marked, "\n"), lambda s: F.btrim(F.regexp_replace(F.translate(s, _UPPER, _LOWER), "[^a-z0-9]+", " ")))
    return F.filter(folded, lambda s: s != "")


# Breaks that folding keeps besides line ends, colons and semicolons: the end of a sentence or text, and a URL.
_END, _URL = "\u0001", "\u0002"
#: Between two words of a sentence: no letter or digit, and at most one line end.
_GAP = r"(?=[^a-z0-9])[ :;]*+\n?+[ :;]*+"


def _pattern(known) -> str:
    """A known sentence, the first group, from a break to a break; a tree of words, so that sentences with one beginning are tried at once."""
    tree: dict = {}
    for s in known:
        at = tree
        for word in s.split(" "):
            at = at.setdefault(word, {})
        at[""] = {}

    def branch(at: dict) -> str:
        ways = []
        for word, below in at.items():
            if word:
                ahead = [word]
                while len(below) == 1 and "" not in below:
                    ((word, below),) = below.items()
                    ahead.append(word)
                way, more = _GAP.join(ahead), {w: b for w, b in below.items() if w}
                if more:
                    way += f"(?:{_GAP}{branch(more)})" + ("?" if "" in below else "")
                ways.append(way)
        return f"(?:{'|'.join(ways)})"

    begin = rf"(?:[\n{_END}][ :;]*+|\G[ ]*+[:;{_URL}][ :;{_URL}]*+)"
    return rf"{begin}({branch(tree)})(?=[ ]*+[\n:;{_END}{_URL}])"


def known_sentences(text: Column, known=SENTENCES) -> Column:
    """The known sentences of a text, in order."""
    lower = F.translate(F.coalesce(text, F.lit("")), _UPPER + _END + _URL, _LOWER + "  ")
    ended = F.regexp_replace(F.regexp_replace(lower, "https?://[^ \t\r\n\f]+", _URL), "[.!?][ \t\r\n\f]+", _END)
    folded = F.regexp_replace(F.concat(F.lit(_END), ended, F.lit(_END)), rf"[^a-z0-9\n:;{_END}{_URL}]+", " ")
    return F.transform(F.regexp_extract_all(folded, F.lit(_pattern(known)), F.lit(1)), lambda s: F.regexp_replace(s, "[^a-z0-9]+", " "))


def recognise(docs: DataFrame, known=SENTENCES, rules=RULES) -> DataFrame:
    """doc_id, n_sentences, sentence_ids (known ones, comma-joined, in text order), licences (comma-joined)."""
    numbers = F.create_map(*(F.lit(x) for pair in zip(known, range(1, len(known) + 1), strict=True) for x in pair))
    ids = F.transform(F.col("_known"), lambda s: F.element_at(numbers, s))
    sequence = F.concat(F.lit(","), F.array_join(ids.cast("array<string>"), ","), F.lit(","))
    found = [F.when(F.contains(F.col("_sequence"), F.lit("," + ",".join(map(str, rule)) + ",")), F.lit(name)) for name, rule in rules]
    return (
        docs.select("doc_id", sentences(F.col("text")).alias("_sentences"), known_sentences(F.col("text"), known).alias("_known"))
        .select("doc_id", F.size("_sentences").cast("long").alias("n_sentences"), sequence.alias("_sequence"))
        .select("doc_id", "n_sentences", F.btrim("_sequence", F.lit(",")).alias("sentence_ids"), F.concat_ws(",", *found).alias("licences"))
    )


def op2_licence_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return recognise(table(spark, sf_dir, "documents"))


def oracle(known=SENTENCES, rules=RULES) -> str:
    quoted = ", ".join(f"'{s}'" for s in known)
    found = ", ".join(f"CASE WHEN contains(q, ',{','.join(map(str, rule))},') THEN '{name}' END" for name, rule in rules)
    return f"""
WITH c AS (SELECT doc_id, string_split(regexp_replace(coalesce(text, ''), '([.!?])[ \\t\\r\\n\\f]+', '\\1' || chr(10), 'g'), chr(10)) AS parts FROM documents),
f AS (SELECT doc_id, list_filter(list_transform(parts, lambda s: trim(regexp_replace(translate(s, '{_UPPER}', '{_LOWER}'), '[^a-z0-9]+', ' ', 'g'))), lambda s: s <> '') AS s FROM c),
g AS (SELECT doc_id, CAST(len(s) AS BIGINT) AS n_sentences, list_filter(list_transform(s, lambda x: coalesce(list_position([{quoted}], x), 0)), lambda i: i > 0) AS ids FROM f),
h AS (SELECT doc_id, n_sentences, coalesce(array_to_string(ids, ','), '') AS sentence_ids, ',' || coalesce(array_to_string(ids, ','), '') || ',' AS q FROM g)
SELECT doc_id, n_sentences, sentence_ids, concat_ws(',', {found}) AS licences FROM h
"""
