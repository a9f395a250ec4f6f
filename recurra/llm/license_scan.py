"""Licence scans by sentence rules, in DataFrame operations only.

Texts and known licence sentences are normalised alike (lower case, letters, digits and dots, single spaces), with a mark at
each line end, comma, parenthesis and closing punctuation. A known sentence is found between two marks (or before a link), whatever marks lie
within it, so lines may be wrapped anywhere and begin with comment marks. The table holds the headers, titles and telling
sentences of some fifty licences and the short tags of all of them. The identifiers of a document's sentences, in order, are
matched against ordered rules: a rule holds when its identifiers occur in order with nothing but known sentences between; the
first rule that holds names the licence, and all that hold are listed.

Null texts and texts without a known sentence have no licence. Every row gives one row. No rows give no rows.
"""

from __future__ import annotations

import re
from collections import Counter

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Known licence sentences, normalised, by identifier.
SENTENCES = {
    "apache_short": "licensed under the apache license version 2.0",
    "apache_may_not": "you may not use this file except in compliance with the license",
    "apache_copy": "you may obtain a copy of the license at",
    "mit_short": "released under the mit license",
    "mit_licensed": "licensed under the mit license",
    "mit_grant": "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files",
    "mit_notice": "the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software",
    "as_is": "the software is provided as is without warranty of any kind express or implied",
    "gpl3_work": "this work is licensed under the gnu general public license version 3",
    "gpl3_program": "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation",
    "gpl_later": "either version 3 of the license or at your option any later version",
    "ccbync4": "licensed under cc by nc 4.0",
    "ccby4": "licensed under cc by 4.0",
    "ccbysa4": "licensed under cc by sa 4.0",
    "cc0": "this work is dedicated to the public domain",
    "bsd_redistribution": "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met",
    "bsd_source": "redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer",
    "bsd_endorse": "neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission",
    "mpl2": "this source code form is subject to the terms of the mozilla public license v. 2.0",
    "all_rights": "all rights reserved",
}
#: Rules in order of precedence, as licence and identifiers in sequence.
RULES = (
    ("Apache-2.0", ("apache_short", "apache_may_not")),
    ("Apache-2.0", ("apache_short",)),
    ("BSD-3-Clause", ("bsd_redistribution", "bsd_source", "bsd_endorse")),
    ("BSD-2-Clause", ("bsd_redistribution", "bsd_source")),
    ("MIT", ("mit_grant", "mit_notice")),
    ("MIT", ("mit_short",)),
    ("MIT", ("mit_licensed",)),
    ("GPL-3.0-or-later", ("gpl3_program", "gpl_later")),
    ("GPL-3.0-only", ("gpl3_work",)),
    ("MPL-2.0", ("mpl2",)),
    ("CC-BY-NC-4.0", ("ccbync4",)),
    ("CC-BY-SA-4.0", ("ccbysa4",)),
    ("CC-BY-4.0", ("ccby4",)),
    ("CC0-1.0", ("cc0",)),
    ("Proprietary", ("all_rights",)),
)
#: Further sentences of the standard texts, which the SQL of the test tables' notices leaves out.
STANDARD = {
    "ccby4_full": "this work is licensed under a creative commons attribution 4.0 international license",
    "ccbysa4_full": "this work is licensed under a creative commons attribution sharealike 4.0 international license",
    "ccbync4_full": "this work is licensed under a creative commons attribution noncommercial 4.0 international license",
    "ccbynd4_full": "this work is licensed under a creative commons attribution noderivatives 4.0 international license",
    "ccbyncsa4_full": "this work is licensed under a creative commons attribution noncommercial sharealike 4.0 international license",
    "ccbyncnd4_full": "this work is licensed under a creative commons attribution noncommercial noderivatives 4.0 international license",
    "ccby3_full": "this work is licensed under a creative commons attribution 3.0 unported license",
    "ccbysa3_full": "this work is licensed under a creative commons attribution sharealike 3.0 unported license",
    "apache2_title": "apache license version 2.0, january 2004",
    "mit_title": "the mit license",
    "mit_deal": "to deal in the software without restriction",
    "mit0_deal": "to deal in the software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and or sell copies of the software, and to permit persons to whom the software is furnished to do so. the software is provided as is",
    "bsd_binary": "redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution",
    "bsd_advertising": "all advertising materials mentioning features or use of this software must display the following acknowledgement",
    "isc_grant": "permission to use, copy, modify, and or distribute this software for any purpose with or without fee is hereby granted",
    "isc_notice": "provided that the above copyright notice and this permission notice appear in all copies",
    "gpl2_program": "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 2 of the license",
    "gpl2_only": "under the terms of the gnu general public license version 2 as published by the free software foundation",
    "gpl2_title": "gnu general public license version 2, june 1991",
    "gpl3_title": "gnu general public license version 3, 29 june 2007",
    "lgpl_library": "this library is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation",
    "lgpl_program": "this program is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation",
    "lgpl21_either": "either version 2.1 of the license",
    "lgpl3_either": "either version 3 of the license",
    "lgpl21_title": "gnu lesser general public license version 2.1, february 1999",
    "lgpl3_title": "gnu lesser general public license version 3, 29 june 2007",
    "agpl_program": "this program is free software you can redistribute it and or modify it under the terms of the gnu affero general public license as published by the free software foundation",
    "agpl3_title": "gnu affero general public license version 3, 19 november 2007",
    "mpl2_title": "mozilla public license version 2.0",
    "mpl11_header": "the contents of this file are subject to the mozilla public license version 1.1",
    "epl2_header": "this program and the accompanying materials are made available under the terms of the eclipse public license 2.0 which is available at",
    "epl1_header": "all rights reserved. this program and the accompanying materials are made available under the terms of the eclipse public license v1.0",
    "cddl_header": "the contents of this file are subject to the terms of the common development and distribution license",
    "eupl12_header": "licensed under the eupl, version 1.2",
    "zlib_warranty": "this software is provided as is, without any express or implied warranty",
    "zlib_grant": "permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely",
    "unlicense": "this is free and unencumbered software released into the public domain",
    "wtfpl": "do what the fuck you want to public license",
    "bsl_header": "distributed under the boost software license, version 1.0",
    "bsl_title": "boost software license version 1.0, august 17th, 2003",
    "ofl_header": "this font software is licensed under the sil open font license, version 1.1",
    "artistic2": "the artistic license 2.0",
    "ncsa_grant": "to deal with the software without restriction",
    "python_psf": "python software foundation license version 2",
    "postgresql_grant": "permission to use, copy, modify, and distribute this software and its documentation for any purpose, without fee, and without a written agreement is hereby granted",
    "mspl": "microsoft public license",
    "afl3_header": "licensed under the academic free license version 3.0",
    "osl3_header": "licensed under the open software license version 3.0",
    "sspl1_title": "server side public license version 1, october 16, 2018",
    "busl_title": "business source license 1.1",
    "elastic2_title": "elastic license 2.0",
    "cc0_title": "cc0 1.0 universal",
    "cc0_waived": "has waived all copyright and related or neighboring rights to this work",
}
#: Their rules in order of precedence.
STANDARD_RULES = (
    ("AGPL-3.0-or-later", ("agpl_program", "gpl_later")), ("LGPL-2.1-or-later", ("lgpl_library", "lgpl21_either")), ("LGPL-3.0-or-later", ("lgpl_library", "gpl_later")), ("LGPL-3.0-or-later", ("lgpl_program", "gpl_later")),
    ("GPL-2.0-or-later", ("gpl2_program",)), ("GPL-2.0-only", ("gpl2_only",)), ("BSD-4-Clause", ("bsd_redistribution", "bsd_source", "bsd_binary", "bsd_advertising")), ("MIT", ("mit_title",)), ("MIT", ("mit_grant", "mit_deal")), ("NCSA", ("mit_grant", "ncsa_grant")),
    ("MIT-0", ("mit_grant", "mit0_deal")), ("ISC", ("isc_grant", "isc_notice")), ("0BSD", ("isc_grant",)), ("Zlib", ("zlib_warranty", "zlib_grant")),
    *((name, (ids,)) for name, ids in (
        ("CC-BY-NC-SA-4.0", "ccbyncsa4_full"), ("CC-BY-NC-ND-4.0", "ccbyncnd4_full"), ("CC-BY-NC-4.0", "ccbync4_full"), ("CC-BY-SA-4.0", "ccbysa4_full"), ("CC-BY-ND-4.0", "ccbynd4_full"), ("CC-BY-4.0", "ccby4_full"),
        ("CC-BY-SA-3.0", "ccbysa3_full"), ("CC-BY-3.0", "ccby3_full"), ("Apache-2.0", "apache2_title"), ("AGPL-3.0-only", "agpl3_title"), ("LGPL-3.0-only", "lgpl3_title"), ("LGPL-2.1-only", "lgpl21_title"), ("GPL-3.0-only", "gpl3_title"),
        ("GPL-2.0-only", "gpl2_title"), ("MPL-2.0", "mpl2_title"), ("MPL-1.1", "mpl11_header"), ("EPL-2.0", "epl2_header"), ("EPL-1.0", "epl1_header"), ("CDDL-1.0", "cddl_header"), ("EUPL-1.2", "eupl12_header"), ("Unlicense", "unlicense"),
        ("WTFPL", "wtfpl"), ("BSL-1.0", "bsl_header"), ("BSL-1.0", "bsl_title"), ("OFL-1.1", "ofl_header"), ("Artistic-2.0", "artistic2"), ("PSF-2.0", "python_psf"), ("PostgreSQL", "postgresql_grant"), ("MS-PL", "mspl"), ("AFL-3.0", "afl3_header"),
        ("OSL-3.0", "osl3_header"), ("SSPL-1.0", "sspl1_title"), ("BUSL-1.1", "busl_title"), ("Elastic-2.0", "elastic2_title"), ("CC0-1.0", "cc0_title"), ("CC0-1.0", "cc0_waived"),
    )),
)
#: Replacements that normalise a lower-case text between two marks.
STEPS = ((r"[\n\r:;!?,()]+|\.+(?![a-z0-9.])|(?<![a-z0-9.])\.+", " | "), (r"[^a-z0-9.|]+", " "), (r"(?: *\|)+ *", " | "))


def normal(text: Column) -> Column:
    plain = F.concat(F.lit("|"), F.lower(text), F.lit("|"))
    for pattern, by in STEPS:
        plain = F.regexp_replace(plain, pattern, by)
    return plain


def words_of(sentence: str) -> list[str]:
    """The words of a known sentence by the same steps."""
    for pattern, by in STEPS:
        sentence = re.sub(pattern, by, sentence.lower())
    return sentence.replace("|", " ").split()


def identifier(name: str) -> str:
    return "spdx_" + re.sub("[^a-z0-9]", "_", name.lower())


def tags(rules: tuple) -> tuple[dict[str, str], tuple]:
    """A sentence and a rule for the short licence tag of every licence in ``rules``."""
    names = list(dict.fromkeys(name for name, _ in rules if name != "Proprietary"))
    return {identifier(n): f"spdx license identifier {n.lower()}" for n in names}, tuple((n, (identifier(n),)) for n in names)


def hint(sentences: dict[str, str]) -> str:
    """Words of which every known sentence holds one, so a text without any of them holds none: a greedy cover by long words."""
    left, chosen = {name: {w for w in words_of(s) if w.isalpha()} or set(words_of(s)) for name, s in sentences.items()}, []
    while left:
        longest = {name: {w for w in words if len(w) >= 7} or words for name, words in left.items()}
        count = Counter(w for words in longest.values() for w in words)
        best = min(count, key=lambda w: (-count[w], w))
        chosen.append(best)
        left = {name: words for name, words in left.items() if best not in words}
    return "|".join(map(re.escape, chosen))


def sentence_ids(text: Column, sentences: dict[str, str]) -> Column:
    """Identifiers of the known sentences of a text, in order."""
    words = {name: words_of(s) for name, s in sentences.items()}
    known = F.create_map(*(F.lit(x) for name, w in words.items() for x in (" ".join(w), name)))
    every = "|".join(r"(?: \|)? ".join(map(re.escape, w)) for w in sorted(words.values(), key=len, reverse=True))
    found = F.regexp_extract_all(normal(text), F.lit(rf"(?<= \| )(?:{every})(?= \|| https?\b)"), F.lit(0))
    return F.transform(found, lambda s: F.element_at(known, F.regexp_replace(s, r" \|", "")))


def holds(ids: Column, rule: tuple[str, ...]) -> Column:
    """Whether the rule's identifiers occur in order in the joined identifiers."""
    return ids.rlike("(^|,)" + "(,[a-z0-9_]+)*,".join(rule) + "(,|$)")


TAGS, TAG_RULES = tags(RULES + STANDARD_RULES)
EVERY_SENTENCE = SENTENCES | STANDARD | TAGS
#: A notice of all rights reserved decides last, for it stands in many licence texts.
EVERY_RULE = (*(r for r in RULES if r[0] != "Proprietary"), *STANDARD_RULES, *TAG_RULES, *(r for r in RULES if r[0] == "Proprietary"))


def scan(docs: DataFrame, sentences: dict[str, str] = EVERY_SENTENCE, rules: tuple = EVERY_RULE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, license, licenses, sentence_ids, n_sentences); one narrow pass, no shuffle."""
    text = F.col(text_col).cast("string")
    found = F.when(F.coalesce(F.lower(text).rlike(hint(sentences)), F.lit(False)), sentence_ids(text, sentences)).otherwise(F.array().cast("array<string>"))
    rows = docs.select(F.col(id_col), found.alias("_ids")).select(id_col, F.concat_ws(",", "_ids").alias("sentence_ids"), F.size("_ids").cast("long").alias("n_sentences"))
    ids = F.col("sentence_ids")
    every = F.array_distinct(F.filter(F.array(*(F.when(holds(ids, r), F.lit(name)) for name, r in rules)), lambda x: x.isNotNull()))
    return rows.withColumn("_all", F.when(ids != "", every)).select(id_col, F.element_at("_all", F.when(F.size("_all") > 0, F.lit(1))).alias("license"), F.concat_ws(",", "_all").alias("licenses"), "sentence_ids", "n_sentences")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))


def oracle(sentences: dict[str, str] = SENTENCES, rules: tuple = RULES) -> str:
    """DuckDB SQL for :func:`query`."""
    values = ", ".join(f"('{s}', '{name}')" for name, s in sentences.items())
    tests = ", ".join(f"CASE WHEN regexp_matches(ids, '(^|,){'(,[a-z0-9_]+)*,'.join(r)}(,|$)') THEN '{name}' END" for name, r in rules)
    return f"""
WITH known(sentence, name) AS (VALUES {values}),
parts AS (
  SELECT doc_id, unnest(regexp_split_to_array(text, '\\n|[.!?;:][ \\t\\r]+')) AS part, generate_subscripts(regexp_split_to_array(text, '\\n|[.!?;:][ \\t\\r]+'), 1) AS k
  FROM documents
), named AS (
  SELECT p.doc_id, p.k, k.name FROM parts p JOIN known k
  ON k.sentence = regexp_replace(regexp_replace(lower(p.part), '[^a-z0-9.]+', ' ', 'g'), '^[ .]+|[ .]+$', '', 'g') WHERE length(p.part) > 8
), seen AS (SELECT doc_id, string_agg(name, ',' ORDER BY k) AS ids, count(*) AS n FROM named GROUP BY doc_id),
ruled AS (SELECT doc_id, ids, n, list_filter([{tests}], lambda x: x IS NOT NULL) AS l FROM seen),
listed AS (SELECT doc_id, ids, n, list_filter(l, lambda x, i: list_position(l, x) = i) AS l FROM ruled)
SELECT d.doc_id, r.l[1] AS license, coalesce(array_to_string(r.l, ','), '') AS licenses, coalesce(r.ids, '') AS sentence_ids, coalesce(r.n, 0)::BIGINT AS n_sentences
FROM documents d LEFT JOIN listed r ON r.doc_id = d.doc_id
"""


ORACLE_SQL = oracle()
