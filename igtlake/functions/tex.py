"""TeX markup as Column functions: stripping, tokens, alignment. All native expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Commands that go with their argument, and wrappers of which the argument stays.
DROPPED = "footnote|footnotetext|label|ref|pageref|index|il|is|hspace|vspace|hfill|citep|citet|cite|citealt|citealp"
KEPT = "textbf|textit|emph|textup|textrm|textsf|texttt|textnormal|underline|uline|mbox|hbox|ensuremath|text|oldstylenums|textsuperscript|textsubscript"
ACCENTS = {"'": "\u0301", "`": "\u0300", "^": "\u0302", '"': "\u0308", "~": "\u0303", "=": "\u0304", "c": "\u0327", "v": "\u030c", "u": "\u0306", "d": "\u0323", "r": "\u030a", "k": "\u0328", "H": "\u030b", ".": "\u0307"}
ROUNDS = 4
#: What a text must hold for stripping to change more than its blanks; escapes and accents; a brace that belongs to no command.
#: Patterns begin with a character, not with a look behind it or a choice, so that most of a text is passed over fast.
_MARKUP, _SIGNS = r"[\\{}~^_]", r"\\(?:[%#$&_{}'`^\"~=.]|[cvudrkH][\s{])"
_SC = r"\\textsc\s*\{([^{}]*)\}"
_OWN = r"\{(?<![A-Za-z\]]\{)"
_CAPS, _END, _GROUP, _JOIN = "\x01", "\x02", "\x03", "\x04"
#: Literals of escaped specials while commands are removed.
_LITERAL = {"%": "\x10", "#": "\x11", "$": "\x12", "&": "\x13", "_": "\x14", "{": "\x15", "}": "\x16"}


def uncomment(c: Column) -> Column:
    """Without comment tails: an unescaped per-cent sign to the line's end."""
    return let(c, lambda x: F.when(F.contains(x, F.lit("%")), F.regexp_replace(x, r"(?m)(?<!\\)%.*$", "")).otherwise(x))


def _inside(c: Column, mark: str, change) -> Column:
    """Apply ``change`` to what stands between ``mark`` and the end mark, wherever it occurs."""
    parts = F.split(c, mark)
    done = F.transform(parts, lambda p, i: F.when(i == 0, p).otherwise(F.concat(change(F.substring_index(p, _END, 1)), F.substr(p, F.instr(p, _END) + 1))))
    return F.array_join(done, "")


def let(c: Column, f) -> Column:
    """``f`` of a value that is computed once, however often ``f`` uses it."""
    return F.element_at(F.transform(F.array(c), f), 1)


def blanks(c: Column) -> Column:
    """Each run of white space as one blank, none at the ends."""
    return F.trim(F.regexp_replace(c, r"\s(?:\s+|(?<! ))", " "))


def without_markup(c: Column, *, smallcaps: str = "upper", group_braces: bool = False) -> Column:
    """What ``stripped`` leaves of TeX, with its white space as it was."""
    return let(c, lambda x: F.when(x.rlike(_MARKUP), let(_undone(x, smallcaps, group_braces), lambda y: _plain(y, group_braces))).otherwise(x))


def strip_markup(c: Column, *, smallcaps: str = "upper", group_braces: bool = False) -> Column:
    """Plain text of TeX, as ``stripped`` finds it."""
    return blanks(without_markup(c, smallcaps=smallcaps, group_braces=group_braces))


def stripped(c: Column, *, smallcaps: str = "upper", group_braces: bool = False) -> Column:
    """struct<text, residue>: plain text of TeX, and whether markup was left that no rule is for.

    Nested braces are undone innermost first, at any depth: ``ROUNDS`` times as fixed
    expressions, which is enough for nearly all, then until a round changes nothing.
    Residue is an unbalanced brace or an unknown command; both are dropped from the text.

    ``smallcaps='upper'`` raises what small capitals hold, so that category labels match the
    standard list; ``'keep'`` leaves their case. With ``group_braces`` a braced group is one
    token: its blanks become U+0004 until tokens are cut.
    """
    said = lambda x: F.struct(blanks(_plain(x, group_braces)).alias("text"), x.rlike(r"[{}]|\\(?!text(?:backslash|ascii))[A-Za-z]").alias("residue"))
    full = lambda x: let(_undone(x, smallcaps, group_braces), said)
    return let(c, lambda x: F.when(x.rlike(_MARKUP), full(x)).otherwise(F.struct(blanks(x).alias("text"), F.lit(False).alias("residue"))))  # most texts hold no markup


def _accents(c: Column) -> Column:
    for accent, mark in ACCENTS.items():
        name = rf"\{accent}" if not accent.isalpha() else accent
        tail = r"\s*\{(\p{L})\}" if accent.isalpha() else r"\s*\{?(\p{L})\}?"
        c = F.regexp_replace(c, rf"\\{name}{tail}", rf"$1{mark}")
    return c


def _undone(c: Column, smallcaps: str, group_braces: bool) -> Column:
    """Without what the rules know; escaped specials stand as single marks."""
    def signs(x: Column) -> Column:
        for sign, mark in _LITERAL.items():
            x = F.replace(x, F.lit("\\" + sign), F.lit(mark))
        return let(x, lambda y: F.when(y.rlike(r"\\(?:['`^\"~=.]|[cvudrkH][\s{])"), _accents(y)).otherwise(y))

    def words(x: Column) -> Column:
        x = F.regexp_replace(x, rf"\\(?:{DROPPED})\*?\s*(?:\[[^\[\]]*\])*\{{[^{{}}]*\}}", "")
        return F.regexp_replace(x, rf"\\(?:{KEPT})\s*\{{([^{{}}]*)\}}", "$1")

    def inside(x: Column) -> Column:
        if smallcaps == "upper":
            x = _inside(x, _CAPS, F.upper)
        return _inside(x, _GROUP, lambda y: F.translate(y, " ", _JOIN)) if group_braces else x

    def groups(x: Column) -> Column:
        return inside(F.regexp_replace(x, rf"{_OWN}([^{{}}]*)\}}", rf"{_GROUP}$1{_END}" if group_braces else "$1"))

    def undo(x: Column) -> Column:
        x = F.when(x.rlike(rf"\\(?!textsc\s*\{{)(?:{DROPPED}|{KEPT})"), words(x)).otherwise(x)
        return groups(F.regexp_replace(x, _SC, rf"{_CAPS}$1{_END}" if smallcaps == "upper" else "$1"))

    open_ = lambda x: F.contains(x, F.lit("{"))
    signed = lambda c: let(c, lambda x: F.when(x.rlike(_SIGNS), signs(x)).otherwise(x))

    def step(text: Column) -> Column:
        return let(undo(text), lambda y: F.struct(y.alias("text"), ((y != text) & open_(y)).alias("more")))

    def on(x: Column) -> Column:
        braces = F.sequence(F.lit(1), F.length(x) - F.length(F.replace(x, F.lit("{"), F.lit(""))))
        return F.aggregate(braces, F.struct(x.alias("text"), F.lit(True).alias("more")), lambda a, _: F.when(a["more"], step(a["text"])).otherwise(a), lambda a: a["text"])

    def deeper(x: Column) -> Column:
        for _ in range(ROUNDS - 1):
            x = let(x, lambda y: F.when(open_(y), undo(y)).otherwise(y))
        return let(x, lambda y: F.when(open_(y), on(y)).otherwise(y))

    def capitals(x: Column) -> Column:
        """A round for a text that holds no other command, accent or escape."""
        x = F.regexp_replace(x, _SC, rf"{_CAPS}$1{_END}" if smallcaps == "upper" else "$1")
        return let(x, lambda y: F.when(open_(y), groups(y)).otherwise(inside(y)))

    first = lambda c: let(c, lambda y: F.when(open_(y), deeper(y)).otherwise(y))
    known = lambda c: let(c, lambda x: F.when(open_(x), first(undo(x))).otherwise(x))
    return let(c, lambda x: F.when(x.rlike(r"\\(?!textsc\s*\{)"), known(signed(x))).when(open_(x), first(capitals(x))).otherwise(x))


def _plain(c: Column, group_braces: bool) -> Column:
    """Without commands and braces that are left, and with the specials written out."""
    return let(c, lambda x: F.when(x.rlike(rf"[\\{{}}~^_{''.join(_LITERAL.values())}\x17\x18\x19]"), _written_out(x, group_braces)).otherwise(x))


def _written_out(c: Column, group_braces: bool) -> Column:
    c = F.regexp_replace(c, r"\\textbackslash\s?", "\x17")
    c = F.regexp_replace(F.regexp_replace(c, r"\\textasciitilde\s?", "\x18"), r"\\textasciicircum\s?", "\x19")
    c = F.regexp_replace(c, r"(?<!\\)~|\\[,;: ]", " ")
    c = F.regexp_replace(c, r"\\[A-Za-z]+\*?\s?", "")
    c = F.regexp_replace(c, r"[{}]" if group_braces else r"[\^_](?=\x15?\w)|[{}]", "")
    return F.translate(c, "".join(_LITERAL.values()) + "\x17\x18\x19", "".join(_LITERAL) + "\\~^")


def tokenize(c: Column) -> Column:
    """Words between blanks; an empty text has none."""
    words = lambda t: F.when(F.contains(t, F.lit(_JOIN)), F.transform(F.split(t, r"\s+"), lambda w: F.translate(w, _JOIN, " "))).otherwise(F.split(t, r"\s+"))
    return let(F.trim(c), lambda t: F.when(t == "", F.array().cast("array<string>")).otherwise(words(t)))


def count_words(c: Column) -> Column:
    """How many words ``tokenize`` cuts from a text once it is as ``blanks`` leaves it."""
    end = lambda w, i: (F.get(w, i) == "").cast("int")
    return let(F.split(c, r"\s+"), lambda w: F.size(w) - end(w, F.lit(0)) - F.when(F.size(w) > 1, end(w, F.size(w) - 1)).otherwise(0))


def may_differ(c: Column, *, group_braces: bool = False) -> Column:
    """Whether stripping may change more of a text than its blanks; with ``group_braces``, whether that option may change what stripping leaves.

    It may where a brace stands behind other than a letter or bracket, where accents or escapes change what stands
    before one, and where signs are that only one of both ways reads.
    """
    own = rf"[\\{{^_{_GROUP}{_JOIN}](?:(?<=[\^_{_GROUP}{_JOIN}])|(?<=\{{)(?<![A-Za-z\]]\{{)|(?<=\\){_SIGNS[2:]})"
    return c.rlike(own if group_braces else _MARKUP)


def align_words(source: Column, gloss: Column) -> Column:
    """array<struct<pos, form, gloss>> of two word arrays of one length; positions from 1."""
    return F.transform(F.arrays_zip(source.alias("form"), gloss.alias("gloss")), lambda x, i: F.struct((i + 1).alias("pos"), x["form"].alias("form"), x["gloss"].alias("gloss")))


def counts_agree(source: Column, gloss: Column) -> Column:
    return F.size(source) == F.size(gloss)


def clean_translation(c: Column) -> Column:
    """struct<text, source_note>: without quotation marks; a bracketed tail with a digit is a note."""
    tail = r"\s*[\(\[]([^\(\)\[\]]*\d[^\(\)\[\]]*)[\)\]]\s*$"
    body = F.regexp_replace(c, tail, "")
    body = F.regexp_replace(body, "^\\s*(?:``|`|\u2018|\u201c|'|\")+\\s*|\\s*(?:''|'|\u2019|\u201d|\")+\\s*$", "")
    return F.struct(F.trim(body).alias("text"), F.nullif(F.regexp_extract(c, tail, 1), F.lit("")).alias("source_note"))
