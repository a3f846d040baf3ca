"""License scan: ordered signature rules behind a keyword prefilter, resolved by priority and containment.

A text becomes its words (A-Z lower-cased, everything that no word may hold turned into one blank).  Rules are regular
expressions over that word string, each with keywords that all its matches hold, a label and a priority; a rule runs on
the texts that hold them, so the prefilter loses no match.  A detection whose interval lies inside one of a higher
priority is suppressed; of detections with the same interval and priority the first rule's stays.

All of it is DataFrame expressions: no Python runs on executors, nothing is shuffled.

Edge cases: null text counts as empty; no words give n_words 0, no labels and score 0; a very long text is scanned
whole; repeated rows each give their row; an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import base

#: Characters no word may hold, with A-Z taken as letters.
NOT_WORD = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
WORD = r"[\p{Alnum}[^\x00-\x7F]]++"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Base phrases and their labels.
PHRASES = (("mit license", "mit"), ("apache license", "apache"), ("general public license", "gpl"))

#: License families: label, SPDX words, name as a pattern over words, site words (empty: none), abbreviation pattern.
FAMILIES = (
    ("mit", "mit", r"mit", "opensource org licenses mit", r"mit x11"),
    ("mit-0", "mit 0", r"mit no attribution", "", r"mit 0"),
    ("x11", "x11", r"x11", "", r"x consortium"),
    ("isc", "isc", r"isc", "opensource org licenses isc", r"isc style"),
    ("apache-1.1", "apache 1 1", r"apache(?: software)? licen[sc]e version 1 1", "apache org licenses license 1 1", r"apache 1 1"),
    ("apache-2.0", "apache 2 0", r"apache(?: software)? licen[sc]e,? (?:version |v)2(?: 0)?", "apache org licenses license 2 0", r"apache 2 0|asl ?2(?: 0)?|apache2"),
    ("gpl-1.0", "gpl 1 0", r"(?:gnu )?general public licen[sc]e (?:version |v)1", "gnu org licenses gpl 1 0", r"gpl ?v?1(?: 0)?"),
    ("gpl-2.0", "gpl 2 0", r"(?:gnu )?general public licen[sc]e (?:version |v)2(?: 0)?", "gnu org licenses old licenses gpl 2 0", r"gpl ?v?2(?: 0)?"),
    ("gpl-3.0", "gpl 3 0", r"(?:gnu )?general public licen[sc]e (?:version |v)3(?: 0)?", "gnu org licenses gpl 3 0", r"gpl ?v?3(?: 0)?"),
    ("lgpl-2.0", "lgpl 2 0", r"(?:gnu )?library general public licen[sc]e(?: version 2)?", "gnu org licenses old licenses lgpl 2 0", r"lgpl ?v?2 0"),
    ("lgpl-2.1", "lgpl 2 1", r"(?:gnu )?lesser general public licen[sc]e (?:version |v)2 1", "gnu org licenses old licenses lgpl 2 1", r"lgpl ?v?2 1"),
    ("lgpl-3.0", "lgpl 3 0", r"(?:gnu )?lesser general public licen[sc]e (?:version |v)3", "gnu org licenses lgpl 3 0", r"lgpl ?v?3(?: 0)?"),
    ("agpl-3.0", "agpl 3 0", r"(?:gnu )?affero general public licen[sc]e(?: (?:version |v)3)?", "gnu org licenses agpl 3 0", r"agpl(?: ?v?3(?: 0)?)?"),
    ("gfdl-1.3", "gfdl 1 3", r"(?:gnu )?free documentation licen[sc]e", "gnu org licenses fdl", r"gfdl"),
    ("bsd-2-clause", "bsd 2 clause", r"(?:simplified bsd|freebsd|2 clause bsd|two clause bsd)", "opensource org licenses bsd 2 clause", r"bsd 2(?: clause)?"),
    ("bsd-3-clause", "bsd 3 clause", r"(?:new bsd|modified bsd|revised bsd|3 clause bsd|three clause bsd)", "opensource org licenses bsd 3 clause", r"bsd 3(?: clause)?"),
    ("bsd-4-clause", "bsd 4 clause", r"(?:original bsd|4 clause bsd|four clause bsd)", "", r"bsd 4(?: clause)?"),
    ("0bsd", "0bsd", r"(?:zero clause bsd|bsd zero clause)", "", r"0bsd"),
    ("mpl-1.1", "mpl 1 1", r"mozilla public licen[sc]e (?:version |v)1 1", "mozilla org mpl 1 1", r"mpl 1 1"),
    ("mpl-2.0", "mpl 2 0", r"mozilla public licen[sc]e(?: (?:version |v)2 0)?", "mozilla org mpl 2 0", r"mpl 2(?: 0)?"),
    ("epl-1.0", "epl 1 0", r"eclipse public licen[sc]e (?:version |v)1 0", "eclipse org legal epl v10", r"epl 1(?: 0)?"),
    ("epl-2.0", "epl 2 0", r"eclipse public licen[sc]e (?:version |v)2 0", "eclipse org legal epl 2 0", r"epl 2(?: 0)?"),
    ("cddl-1.0", "cddl 1 0", r"common development and distribution licen[sc]e", "opensource org licenses cddl1", r"cddl(?: 1(?: 0)?)?"),
    ("cpl-1.0", "cpl 1 0", r"common public licen[sc]e", "", r"cpl 1(?: 0)?"),
    ("ms-pl", "ms pl", r"microsoft public licen[sc]e", "opensource org licenses ms pl", r"ms pl"),
    ("ms-rl", "ms rl", r"microsoft reciprocal licen[sc]e", "", r"ms rl"),
    ("artistic-1.0", "artistic 1 0", r"artistic licen[sc]e(?: 1 0)?", "", r"artistic 1 0"),
    ("artistic-2.0", "artistic 2 0", r"artistic licen[sc]e (?:version |v)?2 0", "perlfoundation org artistic license 2 0", r"artistic 2 0"),
    ("bsl-1.0", "bsl 1 0", r"boost software licen[sc]e", "boost org license 1 0", r"boost 1 0"),
    ("busl-1.1", "busl 1 1", r"business source licen[sc]e", "mariadb com bsl11", r"busl 1 1"),
    ("sspl-1.0", "sspl 1 0", r"server side public licen[sc]e", "", r"sspl(?: v?1)?"),
    ("zlib", "zlib", r"zlib(?: libpng)?", "opensource org licenses zlib", r"zlib libpng"),
    ("libpng", "libpng 2 0", r"png reference library", "", r"libpng 2 0"),
    ("unlicense", "unlicense", r"unlicen[sc]e", "unlicense org", r"the unlicense"),
    ("wtfpl", "wtfpl", r"do what the fuck you want to public licen[sc]e", "wtfpl net", r"wtfpl"),
    ("cc0-1.0", "cc0 1 0", r"(?:creative commons zero|cc0(?: 1 0)? universal)", "creativecommons org publicdomain zero 1 0", r"cc0"),
    ("cc-by-3.0", "cc by 3 0", r"creative commons attribution 3 0", "creativecommons org licenses by 3 0", r"cc by 3 0"),
    ("cc-by-4.0", "cc by 4 0", r"creative commons attribution 4 0", "creativecommons org licenses by 4 0", r"cc by 4 0"),
    ("cc-by-sa-3.0", "cc by sa 3 0", r"creative commons attribution share ?alike 3 0", "creativecommons org licenses by sa 3 0", r"cc by sa 3 0"),
    ("cc-by-sa-4.0", "cc by sa 4 0", r"creative commons attribution share ?alike 4 0", "creativecommons org licenses by sa 4 0", r"cc by sa 4 0"),
    ("cc-by-nc-4.0", "cc by nc 4 0", r"creative commons attribution non ?commercial 4 0", "creativecommons org licenses by nc 4 0", r"cc by nc 4 0"),
    ("cc-by-nd-4.0", "cc by nd 4 0", r"creative commons attribution no ?deriv(?:atives|s) 4 0", "creativecommons org licenses by nd 4 0", r"cc by nd 4 0"),
    ("ofl-1.1", "ofl 1 1", r"sil open font licen[sc]e", "scripts sil org ofl", r"ofl 1 1"),
    ("odbl-1.0", "odbl 1 0", r"open (?:data commons open )?database licen[sc]e", "opendatacommons org licenses odbl", r"odbl"),
    ("python-2.0", "python 2 0", r"python software foundation licen[sc]e", "", r"psf 2 0"),
    ("php-3.01", "php 3 01", r"php licen[sc]e", "php net license", r"php 3 01"),
    ("ruby", "ruby", r"ruby", "", r"ruby s licen[sc]e"),
    ("openssl", "openssl", r"openssl", "", r"openssl ssleay"),
    ("postgresql", "postgresql", r"postgresql", "opensource org licenses postgresql", r"postgres style"),
    ("eupl-1.2", "eupl 1 2", r"european union public licen[sc]e", "", r"eupl(?: v?1 2)?"),
    ("public-domain", "public domain", r"public domain", "", r"public domain dedication"),
    ("proprietary", "proprietary", r"(?:proprietary|commercial)", "", r"all rights reserved"),
)

#: What a family's name, and its abbreviation, cannot do without (any one of the words given).
WORDS_OF = {
    "mit": (" mit ", " mit x11 "), "mit-0": (" mit ", " mit 0 "), "x11": (" x11 ", " x consortium "), "isc": (" isc ", " isc style "),
    "apache-1.1": (" apache ", " apache 1 1 "), "apache-2.0": (" apache ", " apache 2 | asl|apache2 "), "gpl-1.0": (" general public ", " gpl"), "gpl-2.0": (" general public ", " gpl"),
    "gpl-3.0": (" general public ", " gpl"), "lgpl-2.0": (" library general ", " lgpl"), "lgpl-2.1": (" lesser general ", " lgpl"), "lgpl-3.0": (" lesser general ", " lgpl"), "agpl-3.0": (" affero ", " agpl"),
    "gfdl-1.3": (" free documentation ", " gfdl "), "bsd-2-clause": ("bsd ", " bsd 2"), "bsd-3-clause": ("bsd ", " bsd 3"), "bsd-4-clause": ("bsd ", " bsd 4"), "0bsd": ("bsd ", " 0bsd "),
    "mpl-1.1": (" mozilla ", " mpl 1 1 "), "mpl-2.0": (" mozilla ", " mpl 2"), "epl-1.0": (" eclipse ", " epl 1"), "epl-2.0": (" eclipse ", " epl 2"), "cddl-1.0": (" common development ", " cddl"),
    "cpl-1.0": (" common public ", " cpl 1"), "ms-pl": (" microsoft public ", " ms pl "), "ms-rl": (" microsoft reciprocal ", " ms rl "), "artistic-1.0": (" artistic ", " artistic 1 0 "), "artistic-2.0": (" artistic ", " artistic 2 0 "),
    "bsl-1.0": (" boost ", " boost 1 0 "), "busl-1.1": (" business source ", " busl 1 1 "), "sspl-1.0": (" server side ", " sspl"), "zlib": (" zlib ", " zlib libpng "), "libpng": (" png reference ", " libpng 2 0 "),
    "unlicense": (" unlicen", " the unlicense "), "wtfpl": (" do what the ", " wtfpl "), "cc0-1.0": (" commons zero | cc0 ", " cc0 "), "ofl-1.1": (" sil open ", " ofl 1 1 "), "odbl-1.0": (" database ", " odbl "),
    "python-2.0": (" python ", " psf 2 0 "), "php-3.01": (" php ", " php 3 01 "), "ruby": (" ruby ", " ruby s "), "openssl": (" openssl ", " openssl ssleay "), "postgresql": (" postgresql ", " postgres style "),
    "eupl-1.2": (" european union ", " eupl"), "public-domain": (" public domain ", " public domain dedication "), "proprietary": (" proprietary | commercial ", " all rights reserved "),
}

#: How a family may be named: name, priority, where the family's words go, which of its columns; longest first.
TEMPLATES = (
    ("tag", 100, r"spdx license identifier {0}(?: (?:only|or later))?", 1),
    ("site", 90, r"(?:https? )?(?:www )?{0}", 3),
    ("grant", 80, r"(?:licen[sc]ed|released|distributed|made available|redistributed|dual licen[sc]ed) under (?:the )?(?:terms of )?(?:the )?{0}(?: licen[sc]e)?", 2),
    ("terms", 70, r"(?:terms|conditions|provisions) of (?:the )?{0}(?: licen[sc]e)?(?: as published by the free software foundation)?", 2),
    ("name", 60, r"(?:the )?{0} licen[sc]e", 2),
    ("short", 40, r"(?:{0})(?: licen[sc]ed?)?", 4),
)
#: Words of a template that stand in each of its matches.
NEEDS = {"tag": "spdx", "site": "", "grant": " under ", "terms": " of ", "name": "licen", "short": ""}


def rules() -> list[tuple[int, str, tuple[str, ...], str, int, str]]:
    """(order, label, words of which one must stand in the text, words that must too, priority, pattern over
    ' word word ... '), hundreds of them, in order of priority."""
    out = []
    for kind, priority, form, column in TEMPLATES:
        for family in FAMILIES:
            if not family[column]:
                continue
            named = form.format(family[column])
            if kind == "name" and family[2].endswith(("licen[sc]e", ")?")):
                named = family[2]  # the name says "license" itself
            name, short = WORDS_OF.get(family[0], (" creative commons ", f" {family[1]} "))
            held = {"tag": f" {family[1]} ", "site": f" {family[3]} ", "short": short}.get(kind, name)
            need = "" if kind == "name" and "licen" not in named else NEEDS[kind]
            out.append((len(out), family[0], tuple(held.split("|")), need, priority, f"(?<= )(?:{named})(?= )"))
    return out


def _gate() -> str:
    """A pattern that a text holds exactly if its word string holds a keyword of a rule, or a base phrase: one look at
    the raw text instead of making words of it."""
    by_start: dict[str, list[str]] = {}
    for k in sorted({k for r in rules() for k in r[2]} | {f" {p} " for p, _ in PHRASES}):
        words = k.split()
        form = NOT_WORD.join(words)[1:] + (rf"(?={NOT_WORD}|\z)" if k.endswith(" ") else "")
        by_start.setdefault(k[:2] if k[0] == " " else k[0], []).append(form)
    part = lambda blank: "|".join(f"{s[-1]}(?:{'|'.join(forms)})" for s, forms in by_start.items() if (s[0] == " ") == blank)
    return rf"(?i)(?:\A|{NOT_WORD[:-1]})(?:{part(True)})|{part(False)}"


def word_string(text: Column) -> Column:
    """' w1 w2 ... ': the words of a text, lower-cased, each between single blanks; ' ' where there are none."""
    inner = F.trim(F.regexp_replace(F.translate(text, UPPER, LOWER), NOT_WORD, " "))
    return F.when(inner == "", F.lit(" ")).otherwise(F.concat(F.lit(" "), inner, F.lit(" ")))


def _blanks(text: str) -> str:
    return f"(length({text}) - length(replace({text}, ' ', '')))"


_BASE = "(?<= )(?:" + "|".join(p for p, _ in PHRASES) + ")(?= )"

_SPAN = "struct<s:int,e:int,priority:int,rule:int,label:string>"
#: All spans of rule r in ``words``: running sums over the text between matches and the matches.
_SPANS = base.running(
    "filter(zip_with(regexp_extract_all(words, r.pattern, 0), split(words, r.pattern), (m, gap) -> struct(length(gap) as skip, length(m) as n)), x -> x.n is not null)",
    _SPAN, "t + x.skip + x.n",
    "array(struct(acc.at + x.skip as s, acc.at + x.skip + x.n as e, r.priority as priority, r.rule as rule, r.label as label))",
)


def _suppress(found: str, tiers: list[int]) -> str:
    """Sweep detections by start, longest and strongest first, keeping the furthest end seen of each priority: a
    detection is inside one of a higher priority exactly if such an end reaches its own."""
    ends = ", ".join(f"-1 as t{p}" for p in tiers)
    moved = ", ".join(f"if(x.priority = {p}, greatest(acc.t{p}, x.e), acc.t{p}) as t{p}" for p in tiers)
    inside = " or ".join(f"(x.priority < {p} and acc.t{p} >= x.e)" for p in tiers)
    twin = "exists(slice(acc.got, -1, 1), y -> y.s = x.s and y.e = x.e and y.priority = x.priority)"
    ordered = f"array_sort({found}, (a, b) -> case when a.s <> b.s then a.s - b.s when a.e <> b.e then b.e - a.e when a.priority <> b.priority then b.priority - a.priority else a.rule - b.rule end)"
    return f"""
aggregate({ordered},
  struct({ends}, cast(array() as array<{_SPAN}>) as got),
  (acc, x) -> struct({moved}, if({inside} or (size(acc.got) > 0 and {twin}), acc.got, concat(acc.got, array(x))) as got),
  acc -> acc.got)
"""


def scan(docs: DataFrame) -> DataFrame:
    """doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score, detections (word intervals)."""
    quoted = lambda s: "'" + s.replace("\\", "\\\\").replace("'", "\\'") + "'"
    table = rules()
    tiers = sorted({r[4] for r in table})
    listed = F.array(*(F.struct(F.lit(o).alias("rule"), F.lit(label).alias("label"), F.array(*map(F.lit, k)).alias("any"), F.lit(n).alias("need"), F.lit(p).alias("priority"), F.lit(x).alias("pattern")) for o, label, k, n, p, x in table))
    keywords = F.array(*(F.lit(k) for k in sorted({k for r in table for k in (*r[2], r[3])})))
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    out = docs.select("doc_id", text.alias("text")).select("doc_id", F.regexp_count("text", F.lit(WORD)).cast("long").alias("n_words"), F.when(F.col("text").rlike(_gate()), word_string(F.col("text"))).alias("words"))
    # keyword prefilter, then the rules that are left, then suppression
    out = out.withColumn("held", F.filter(keywords, lambda k: F.col("words").contains(k)))
    out = out.withColumn("active", F.when(F.col("words").isNotNull(), F.filter(listed, lambda r: F.array_contains(F.col("held"), r["need"]) & F.arrays_overlap(F.col("held"), r["any"]))))
    out = out.withColumn("found", F.expr(f"flatten(transform(active, r -> {_SPANS}))"))
    out = out.withColumn("kept", F.expr(_suppress("found", tiers)))
    out = out.withColumn("segments", F.when(F.col("words").contains(" license "), F.split("words", _BASE)))
    out = out.withColumn("places", F.when(F.size("segments") > 1, F.regexp_extract_all("words", F.lit(_BASE), 0)))
    labels = sorted(PHRASES, key=lambda x: x[1])
    out = out.withColumn("base_labels", F.concat_ws(",", *(F.when(F.col("words").contains(f" {p} "), F.lit(n)) for p, n in labels)))
    word = lambda at: f"cast({_blanks(f'substring(words, 1, {at} + 1)')} - 1 as long)"
    last = _blanks("element_at(segments, -1)")
    return out.select(
        "doc_id",
        "n_words",
        F.expr("cast(coalesce(size(places), 0) as long)").alias("n_base"),
        F.expr(f"if(places is not null, cast({_blanks('segments[0]')} - 1 as long), null)").alias("first_word"),
        F.expr(f"if(places is not null, n_words - ({last} - 1) - ({_blanks('element_at(places, -1)')} + 1), null)").alias("last_word"),
        "base_labels",
        F.expr("array_join(array_sort(array_distinct(concat(filter(split(base_labels, ','), x -> x <> ''), coalesce(transform(kept, x -> x.label), array())))), ',')").alias("labels"),
        F.expr("greatest(if(places is not null, 0.5D, 0D), coalesce(array_max(transform(kept, x -> x.priority)), 0) / 100D)").alias("score"),
        F.expr(f"coalesce(transform(kept, x -> struct(x.label as label, x.priority as priority, {word('x.s')} as first_word, {word('x.e')} - 1 as last_word)), array())").alias("detections"),
    )


def op1_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents scanned for licenses."""
    return scan(base.table(spark, sf_dir, "documents")).drop("detections")
