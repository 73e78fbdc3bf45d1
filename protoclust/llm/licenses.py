"""License scans by sentence rules, in DataFrame functions only.

A text is cut in pieces (line ends, and blanks after a full stop, exclamation or question mark). A piece is normalised
(A-Z lowered, everything but letters, digits and dots made one blank, ends trimmed) and looked up in a table of known
licence sentences, alone and joined with the pieces before it in its paragraph, as far as these begin a known sentence: so
sentences wrapped over lines, behind comment marks too, and those with a full stop inside are found. A joined sentence takes
the place of all its pieces. The identifiers found, in order, with ``?`` for each stretch of other sentences, form a sequence;
ordered licence rules (longer and more special ones first) are matched against it, each use taking its identifiers out.
``licenses`` names the licences found in the order of the rules. A text without known sentences has an empty sequence.

Each known sentence holds one of a few words, and only texts with one are cut at all. Row by row, so rows never move.

Defined results: a null or empty text has no sentences and no licence; repeated rows and null ids give a row each; extra
columns are dropped. Known sentences that no rule takes are counted in ``n_left``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

# Identifiers and the names that licences go by, normalised.
NAMES = {
    "MIT": ("mit license", "mit licence", "expat license", "mit"),
    "Apache-2.0": ("apache license version 2.0", "apache license 2.0", "apache 2.0 license", "apache 2.0"),
    "GPL-3.0": ("gnu general public license version 3", "gnu general public license v3", "gnu general public license v3.0", "gnu gpl version 3", "gpl 3.0", "gplv3"),
    "GPL-2.0": ("gnu general public license version 2", "gnu general public license v2", "gnu general public license v2.0", "gnu gpl version 2", "gpl 2.0", "gplv2"),
    "LGPL-3.0": ("gnu lesser general public license version 3", "gnu lesser general public license v3", "lgpl 3.0"),
    "LGPL-2.1": ("gnu lesser general public license version 2.1", "gnu lesser general public license v2.1", "lgpl 2.1"),
    "AGPL-3.0": ("gnu affero general public license version 3", "gnu affero general public license v3", "agpl 3.0"),
    "MPL-2.0": ("mozilla public license version 2.0", "mozilla public license 2.0", "mpl 2.0"),
    "BSD-2-Clause": ("bsd 2 clause license", "simplified bsd license", "bsd 2 clause"),
    "BSD-3-Clause": ("bsd 3 clause license", "new bsd license", "modified bsd license", "bsd 3 clause"),
    "ISC": ("isc license", "isc"),
    "Unlicense": ("unlicense",),
    "CC0-1.0": ("cc0 1.0", "cc0 1.0 universal", "creative commons zero v1.0 universal"),
    "CC-BY-4.0": ("cc by 4.0", "creative commons attribution 4.0 international license"),
    "CC-BY-SA-4.0": ("cc by sa 4.0", "creative commons attribution sharealike 4.0 international license"),
    "CC-BY-NC-4.0": ("cc by nc 4.0", "creative commons attribution noncommercial 4.0 international license"),
    "CC-BY-ND-4.0": ("cc by nd 4.0", "creative commons attribution noderivatives 4.0 international license"),
    "CC-BY-NC-SA-4.0": ("cc by nc sa 4.0", "creative commons attribution noncommercial sharealike 4.0 international license"),
}
OPENINGS = ("licensed under", "released under", "distributed under", "available under", "this work is licensed under", "this file is licensed under", "this software is licensed under", "this project is licensed under", "this program is licensed under", "this text is licensed under")
# Sentences of full licence texts and file headers, normalised.
SENTENCES = {
    "mit-grant": "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so subject to the following conditions",
    "mit-notice": "the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software",
    "as-is-warranty": "the software is provided as is without warranty of any kind express or implied including but not limited to the warranties of merchantability fitness for a particular purpose and noninfringement",
    "mit-liability": "in no event shall the authors or copyright holders be liable for any claim damages or other liability whether in an action of contract tort or otherwise arising from out of or in connection with the software or the use or other dealings in the software",
    "apache-comply": "licensed under the apache license version 2.0 the license you may not use this file except in compliance with the license",
    "apache-copy": "you may obtain a copy of the license at http www.apache.org licenses license 2.0",
    "apache-basis": "unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis without warranties or conditions of any kind either express or implied",
    "apache-limits": "see the license for the specific language governing permissions and limitations under the license",
    "gpl2-later": "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 2 of the license or at your option any later version",
    "gpl3-later": "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 3 of the license or at your option any later version",
    "gpl-hope": "this program is distributed in the hope that it will be useful but without any warranty without even the implied warranty of merchantability or fitness for a particular purpose",
    "gpl-details": "see the gnu general public license for more details",
    "bsd-grant": "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met",
    "bsd-source": "redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer",
    "bsd-binary": "redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution",
    "bsd-endorse": "neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission",
    "isc-grant": "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies",
    "mpl-subject": "this source code form is subject to the terms of the mozilla public license v. 2.0",
    "public-domain": "this is free and unencumbered software released into the public domain",
    "reserved": "all rights reserved",
}
#: Ordered licence rules over identifiers; the names' own short forms follow these.
RULES = (
    ("MIT", ("mit-grant", "mit-notice", "as-is-warranty", "mit-liability")),
    ("MIT", ("mit-grant", "mit-notice", "as-is-warranty")),
    ("MIT", ("mit-grant", "mit-notice")),
    ("Apache-2.0", ("apache-comply", "apache-copy", "apache-basis", "apache-limits")),
    ("Apache-2.0", ("apache-comply", "apache-copy")),
    ("Apache-2.0", ("apache-comply",)),
    ("GPL-2.0-or-later", ("gpl2-later", "gpl-hope", "gpl-details")),
    ("GPL-2.0-or-later", ("gpl2-later",)),
    ("GPL-3.0-or-later", ("gpl3-later", "gpl-hope", "gpl-details")),
    ("GPL-3.0-or-later", ("gpl3-later",)),
    ("BSD-3-Clause", ("bsd-grant", "bsd-source", "bsd-binary", "bsd-endorse")),
    ("BSD-2-Clause", ("bsd-grant", "bsd-source", "bsd-binary")),
    ("ISC", ("isc-grant",)),
    ("MPL-2.0", ("mpl-subject",)),
    ("Unlicense", ("public-domain",)),
    ("all-rights-reserved", ("reserved",)),
    *((name, (f"name-{name}",)) for name in NAMES),
)
#: Each known sentence holds one of these.
HINTS = ("licen", "warrant", "permi", "redistribut", "copyright", "public domain", "rights reserved", "released under", "distributed under", "available under", "in no event")
_BREAK, _BLANKS, _ENDS = r"([.!?])[\x20\x09-\x0D]+", r"[^0-9a-z.]+", r"^[. ]+|[. ]+$"
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def known() -> dict[str, str]:
    """Normalised sentence to identifier; the short forms are every opening before every name."""
    out = {text: name for name, text in SENTENCES.items()}
    for name, forms in NAMES.items():
        for form in forms:
            for opening in OPENINGS:
                out[f"{opening} {form}"] = out[f"{opening} the {form}"] = out[f"{opening} the terms of the {form}"] = f"name-{name}"
            out[f"license {form}"] = f"name-{name}"
        for spdx in (name.lower(), f"{name.lower()}-only", f"{name.lower()}-or-later"):
            out["spdx license identifier " + spdx.replace("-", " ")] = f"name-{name}"
    return out


def openings(sentences) -> set[str]:
    """What known sentences begin with, as far as any blank in them: there a line may end."""
    return {" ".join(w[:i]).rstrip(".") for w in (x.split(" ") for x in sentences) for i in range(1, len(w))}


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_known, sequence, licenses, n_left) for every row."""
    low = F.translate(F.coalesce(F.col(text_col).cast("string"), F.lit("")), _UPPER, _LOWER)
    table_ = known()
    lookup = F.create_map(*[F.lit(x) for pair in table_.items() for x in pair])
    starts = openings(table_)
    hint = F.col("_low").rlike("|".join(h.replace(" ", r"[^0-9a-z.]+") for h in HINTS))
    parts = F.split(F.regexp_replace(F.col("_low"), _BREAK, "$1\n"), "\n")

    def tidy(s):
        return F.struct(F.regexp_replace(F.regexp_replace(s, _BLANKS, " "), _ENDS, "").alias("t"), s.rlike(r"\.[\x20\x09-\x0D]*$").alias("dot"))

    def step(state, p):
        # sentences begun earlier, with this piece added; a known one takes the place of all its pieces
        own = F.concat(state["out"], F.lit("<"), F.when(p["t"].isin(*table_), F.element_at(lookup, p["t"])).otherwise(F.lit("?")), F.lit(">"))
        longer = F.transform(state["live"], lambda x: F.struct(F.concat(x["text"], F.when(state["dot"], F.lit(". ")).otherwise(F.lit(" ")), p["t"]).alias("text"), x["at"].alias("at")))

        def joined(more):
            whole = F.filter(more, lambda x: x["text"].isin(*table_))
            alive = F.filter(F.concat(more, F.array(F.struct(p["t"].alias("text"), state["out"].alias("at")))), lambda x: x["text"].isin(*starts))
            out = F.when(F.size(whole) > 0, F.concat(whole[0]["at"], F.lit("<"), F.element_at(lookup, whole[0]["text"]), F.lit(">"))).otherwise(own)
            return F.struct(out.alias("out"), alive.alias("live"), p["dot"].alias("dot"))

        return F.when(p["t"] == "", F.struct(state["out"].alias("out"), none.alias("live"), F.lit(False).alias("dot"))).otherwise(F.transform(F.array(longer), joined)[0])

    none = F.lit(None).cast("array<struct<text:string,at:string>>")
    none = F.coalesce(none, F.array().cast("array<struct<text:string,at:string>>"))
    start = F.struct(F.lit("").alias("out"), none.alias("live"), F.lit(False).alias("dot"))
    names = F.aggregate(F.transform(parts, tidy), start, step)["out"]
    out = docs.select(F.col(id_col), low.alias("_low"))
    empty = F.lit("")
    out = out.select(id_col, F.when(hint, names).otherwise(empty).alias("_ids"))
    short = F.regexp_replace(F.col("_ids"), r"(<\?>)+", "<?>")
    out = out.select(id_col, F.when(short.contains("<") & (short != "<?>"), short).otherwise(empty).alias("sequence"))
    left, found = F.col("sequence"), []
    for name, ids in RULES:
        rule = "".join(f"<{i}>" for i in ids)
        found.append(F.when(F.contains(left, F.lit(rule)), F.lit(name)))
        left = F.replace(left, F.lit(rule), F.lit("|"))
    count = lambda c: (F.regexp_count(c, F.lit("<[^?<>]+>"))).cast("long")
    return out.select(
        id_col,
        count(F.col("sequence")).alias("n_known"),
        F.col("sequence"),
        F.array_join(F.array_distinct(F.array_compact(F.array(*found))), ",").alias("licenses"),
        count(left).alias("n_left"),
    )


def op6_license_scans(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(table(spark, sf_dir, "documents"))


def _oracle() -> str:
    keys, ids = zip(*known().items(), strict=True)
    quoted = lambda xs: "[" + ", ".join("'" + x.replace("'", "''") + "'" for x in xs) + "]"
    left, found = "sequence", []
    for name, rule_ids in RULES:
        rule = "".join(f"<{i}>" for i in rule_ids)
        found.append(f"CASE WHEN contains({left}, '{rule}') THEN '{name}' END")
        left = f"replace({left}, '{rule}', '|')"
    return f"""
WITH k AS MATERIALIZED (SELECT map({quoted(keys)}, {quoted(ids)}) AS m),
a AS (SELECT doc_id, translate(coalesce(text, ''), '{_UPPER}', '{_LOWER}') AS low, row_number() OVER () AS r FROM documents),
s AS (SELECT r, unnest(string_split(regexp_replace(low, '{_BREAK}', '\\1' || chr(10), 'g'), chr(10))) AS x,
  generate_subscripts(string_split(regexp_replace(low, '{_BREAK}', '\\1' || chr(10), 'g'), chr(10)), 1) AS i FROM a),
t AS (SELECT r, i, regexp_replace(regexp_replace(x, '{_BLANKS}', ' ', 'g'), '{_ENDS}', '', 'g') AS x FROM s),
q AS (SELECT r, string_agg('<' || coalesce((SELECT m FROM k)[x], '?') || '>', '' ORDER BY i) AS ids FROM t WHERE x <> '' GROUP BY r),
z AS (SELECT doc_id, CASE WHEN regexp_matches(ids, '<[^?]') THEN regexp_replace(ids, '(<[?]>)+', '<?>', 'g') ELSE '' END AS sequence FROM a LEFT JOIN q USING (r)),
f AS (SELECT *, [{", ".join(found)}] AS f FROM z)
SELECT doc_id, len(regexp_extract_all(sequence, '<[^?<>]+>'))::BIGINT AS n_known, sequence,
  array_to_string(list_filter(list_transform(range(1, {len(found) + 1}), lambda j: CASE WHEN list_position(f, f[j]) = j THEN f[j] END), lambda v: v IS NOT NULL), ',') AS licenses,
  len(regexp_extract_all({left}, '<[^?<>]+>'))::BIGINT AS n_left FROM f
"""


QUERIES = {"op6_license_scans": op6_license_scans}
ORACLES = {"op6_license_scans": _oracle()}
