"""Licence recognition by sentences and rules over them.

A text is cut into sentences; each is normalised and looked up among known licence
sentences, which gives it an identifier; the sequence of identifiers is matched against
ordered rules. The longest rule at a position wins. Words of a known sentence match whole words
only, and any number of words may stand where a sentence leaves them open.
"""

from __future__ import annotations

import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridsqueeze.llm.common import clear_names, text_udf

# fixed values: sentences of public licences and notices, normalised; {} stands for any words
SENTENCES = {
    "mit-grant": "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files {}",
    "mit-include": "the above copyright notice and this permission notice {}shall be included in all copies or substantial portions of the software",
    "as-is": "the software is provided as is without warranty of any kind {}",
    "mit-name": "{}(?:released|licensed|distributed|available|provided)(?: \\w+)? under the(?: terms of the)? mit licen[sc]e{}",
    "apache-2-name": "{}(?:released|licensed|distributed|available|provided)(?: \\w+)? under the(?: terms of the)? apache licen[sc]e(?: version)? (?:2 0|2){}",
    "apache-2-use": "you may not use this file except in compliance with the license",
    "apache-2-copy": "you may obtain a copy of the license at{}",
    "apache-2-as-is": "unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis {}",
    "gpl-3-name": "{}(?:released|licensed|distributed|available|provided)(?: \\w+)? under the(?: terms of the)? gnu general public licen[sc]e(?: as published by the free software foundation)?(?: either)?(?: version)? (?:v?3(?: 0)?){}",
    "gpl-2-name": "{}(?:released|licensed|distributed|available|provided)(?: \\w+)? under the(?: terms of the)? gnu general public licen[sc]e(?: as published by the free software foundation)?(?: either)?(?: version)? (?:v?2(?: 0)?){}",
    "agpl-redistribute": "{}is free software you can redistribute it and or modify it under the terms of the gnu affero general public license {}",
    "lgpl-redistribute": "{}is free software you can redistribute it and or modify it under the terms of the gnu (?:lesser|library) general public license {}",
    "gpl-3-redistribute": "{}is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation {}version 3 {}",
    "gpl-2-redistribute": "{}is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation {}version 2 {}",
    "gpl-redistribute": "(?:this program|{}) is free software you can redistribute it and or modify it under the terms of the gnu general public license {}",
    "gpl-hope": "this program is distributed in the hope that it will be useful but without any warranty {}",
    "lgpl-name": "{}under the(?: terms of the)? gnu (?:lesser|library) general public licen[sc]e{}",
    "agpl-name": "{}under the(?: terms of the)? gnu affero general public licen[sc]e{}",
    "mpl-2-name": "{}(?:subject to the terms of|under)(?: the)?(?: terms of the)? mozilla public licen[sc]e(?: v| version)? ?2(?: 0)?{}",
    "bsd-name": "{}under the(?: terms of the)? (?:2 clause |3 clause |simplified |new |modified )?bsd(?: 2 clause| 3 clause)? licen[sc]e{}",
    "bsd-redistribute": "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met{}",
    "bsd-source": "{}redistributions of source code must retain the above copyright notice {}",
    "bsd-binary": "{}redistributions in binary form must reproduce the above copyright notice {}",
    "bsd-endorse": "{}neither the name of {} may be used to endorse or promote products {}",
    "isc-grant": "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted {}",
    "boost-grant": "permission is hereby granted free of charge to any person or organization obtaining a copy of the software and accompanying documentation covered by this license {}",
    "zlib-as-is": "this software is provided as is without any express or implied warranty",
    "zlib-grant": "permission is granted to anyone to use this software for any purpose including commercial applications and to alter it and redistribute it freely {}",
    "zlib-origin": "{}the origin of this software must not be misrepresented {}",
    "zlib-altered": "{}altered source versions must be plainly marked as such {}",
    "zlib-notice": "{}this notice may not be removed or altered from any source distribution",
    "epl-2-name": "{}eclipse public licen[sc]e(?: v| version)? ?2(?: 0)?{}",
    "epl-1-name": "{}eclipse public licen[sc]e(?: v| version)? ?1(?: 0)?{}",
    "unlicense": "this is free and unencumbered software released into the public domain",
    "cc0-name": "{}(?:cc0|cc 0 1 0|cc zero|creative commons zero)(?: 1 0)?(?: universal)?{}",
    "cc-by-nc-nd": "{}(?:cc by nc nd|creative commons attribution non ?commercial no ?deriv\\w*){}",
    "cc-by-nc-sa": "{}(?:cc by nc sa|creative commons attribution non ?commercial share ?alike){}",
    "cc-by-nc": "{}(?:cc by nc|creative commons attribution non ?commercial){}",
    "cc-by-sa": "{}(?:cc by sa|creative commons attribution share ?alike){}",
    "cc-by-nd": "{}(?:cc by nd|creative commons attribution no ?deriv\\w*){}",
    "cc-by": "{}(?:cc by [1-4] [05]|cc by licen[sc]e|licen[sc]ed?(?: under)?(?: an?| the)? cc by|creative commons attribution)(?: [1-4] 0)?(?: international)?{}",
    "reserved": "{}all rights reserved{}",
}
# fixed values: identifiers of the SPDX list that notices name most
SPDX = ("0BSD", "AFL-3.0", "AGPL-3.0", "AGPL-3.0-only", "AGPL-3.0-or-later", "Apache-1.1", "Apache-2.0", "Artistic-2.0", "BSD-2-Clause", "BSD-3-Clause", "BSD-4-Clause", "BSL-1.0", "CC-BY-3.0", "CC-BY-4.0", "CC-BY-NC-4.0", "CC-BY-NC-SA-4.0", "CC-BY-SA-3.0", "CC-BY-SA-4.0", "CC0-1.0", "CDDL-1.0", "EPL-1.0", "EPL-2.0", "EUPL-1.2", "GPL-2.0", "GPL-2.0-only", "GPL-2.0-or-later", "GPL-3.0", "GPL-3.0-only", "GPL-3.0-or-later", "ISC", "LGPL-2.1", "LGPL-2.1-only", "LGPL-2.1-or-later", "LGPL-3.0", "LGPL-3.0-only", "LGPL-3.0-or-later", "MIT", "MIT-0", "MPL-1.1", "MPL-2.0", "MS-PL", "NCSA", "OFL-1.1", "PostgreSQL", "PSF-2.0", "Python-2.0", "Unlicense", "UPL-1.0", "W3C", "WTFPL", "Zlib")
# fixed values: ordered rules, identifier sequence to licence; the more specific before the less
RULES = (
    (("mit-grant", "mit-include", "as-is"), "MIT"),
    (("mit-grant", "mit-include"), "MIT"),
    (("mit-grant",), "MIT"),
    (("bsd-redistribute", "bsd-source", "bsd-binary", "bsd-endorse"), "BSD-3-Clause"),
    (("bsd-redistribute", "bsd-source", "bsd-binary"), "BSD-2-Clause"),
    (("apache-2-name", "apache-2-use", "apache-2-copy", "apache-2-as-is"), "Apache-2.0"),
    (("apache-2-name", "apache-2-use", "apache-2-copy"), "Apache-2.0"),
    (("apache-2-name",), "Apache-2.0"),
    (("gpl-3-redistribute", "gpl-hope"), "GPL-3.0"),
    (("gpl-3-redistribute",), "GPL-3.0"),
    (("gpl-2-redistribute", "gpl-hope"), "GPL-2.0"),
    (("gpl-2-redistribute",), "GPL-2.0"),
    (("lgpl-redistribute",), "LGPL"),
    (("agpl-redistribute",), "AGPL"),
    (("gpl-redistribute", "gpl-hope"), "GPL"),
    (("gpl-3-name",), "GPL-3.0"),
    (("gpl-2-name",), "GPL-2.0"),
    (("gpl-redistribute",), "GPL"),
    (("lgpl-name",), "LGPL"),
    (("agpl-name",), "AGPL"),
    (("mpl-2-name",), "MPL-2.0"),
    (("bsd-name",), "BSD"),
    (("mit-name",), "MIT"),
    (("isc-grant", "as-is"), "ISC"),
    (("isc-grant",), "ISC"),
    (("boost-grant",), "BSL-1.0"),
    (("zlib-as-is", "zlib-grant", "zlib-origin", "zlib-altered", "zlib-notice"), "Zlib"),
    (("zlib-grant", "zlib-origin"), "Zlib"),
    (("epl-2-name",), "EPL-2.0"),
    (("epl-1-name",), "EPL-1.0"),
    (("unlicense",), "Unlicense"),
    (("cc0-name",), "CC0-1.0"),
    (("cc-by-nc-nd",), "CC-BY-NC-ND"),
    (("cc-by-nc-sa",), "CC-BY-NC-SA"),
    (("cc-by-nc",), "CC-BY-NC"),
    (("cc-by-sa",), "CC-BY-SA"),
    (("cc-by-nd",), "CC-BY-ND"),
    (("cc-by",), "CC-BY"),
    (("reserved",), "All rights reserved"),
)
#: Every known sentence holds one of these, so a sentence without any needs no closer look.
CUES = r"(?i)licen[sc]|permission|warranty|redistribut|copyright|reserved|cc[\W_]*0|cc[\W_]*by|cc[\W_]*zero|creative[\W_]+commons|public[\W_]+domain|compliance|free[\W_]+software|neither[\W_]+the[\W_]+name|misrepresented|altered"
_CUE = re.compile(CUES.removeprefix("(?i)"), re.I)
_CUT = re.compile(r"(?<=[.!?;])\s+(?=[^a-z])")
_SPDX = re.compile(r"SPDX-License-Identifier\s*:\s*([\w.+() -]+)", re.I)
_CANON = {x.lower(): x for x in SPDX}


def _compiled(sentence: str) -> list[re.Pattern]:
    """The fixed parts of a known sentence in order, as whole words; the first and last are anchored where no words may be beside them."""
    # any words before the rest include the named ones
    parts = sentence.replace("(?:this program|{})", "{}").split("{}")
    edge = lambda anchored, mark, side: mark if anchored else side
    return [re.compile(edge(i == 0, r"\A", r"(?<!\S)") + f"(?:{p.strip()})" + edge(i == len(parts) - 1, r"\Z", r"(?!\S)")) for i, p in enumerate(parts) if p.strip()]


_KNOWN = [(k, _compiled(p)) for k, p in SENTENCES.items()]


def normalise(sentence: str) -> str:
    """Lower case, comment marks and punctuation out, one space between words."""
    return " ".join(re.findall(r"[^\W_]+", sentence.lower()))


def identify(sentence: str) -> str | None:
    """The identifier of a normalised sentence, or None."""
    for name, parts in _KNOWN:
        end = 0
        for part in parts:
            # any number of words may lie between two parts, so the first place of each is as good as a later one
            m = part.search(sentence, end)
            if m is None:
                break
            end = m.end()
        else:
            return name
    return None


def identifiers(sentence: str) -> list[str]:
    """What one sentence of a text holds: the licences that an SPDX tag names, or the identifier of a known sentence."""
    if not _CUE.search(sentence):
        return []
    if tag := _SPDX.search(sentence):
        return [f"spdx:{_CANON.get(x.lower(), x)}" for x in re.findall(r"[\w.+-]+", tag[1].split("  ")[0]) if x.upper() not in ("AND", "OR", "WITH")]
    return [x] if (x := identify(normalise(sentence))) else []


def scan_text(text: str) -> list[str]:
    """The identifiers of a text in order.

    Paragraphs end at empty lines. The lines of one are read joined, for a notice may be wrapped, and
    one by one, for lines may lack full stops; the reading that recognises more counts, joined if both do alike.
    """
    out: list[str] = []
    para: list[str] = []
    for line in [*text.split("\n"), ""]:
        if line.strip():
            para.append(line)
            continue
        if para and any(_CUE.search(x) for x in (*para, " ".join(para))):
            tagged = any(_SPDX.search(x) for x in para)
            joined = [] if tagged else [x for s in _CUT.split(" ".join(para)) for x in identifiers(s)]
            single = [x for p in para for s in _CUT.split(p) for x in identifiers(s)]
            out += single if len(single) > len(joined) else joined
        para = []
    return out


def match(text: str) -> tuple[list[str], list[str]]:
    """(identifiers in order, licences in order of their first match) of a text."""
    if not _CUE.search(text):
        return [], []
    ids = scan_text(text)
    found, i = [], 0
    while i < len(ids):
        if ids[i].startswith("spdx:"):
            found.append(ids[i][5:])
            i += 1
            continue
        best = max((r for r in RULES if tuple(ids[i : i + len(r[0])]) == r[0]), key=lambda r: len(r[0]), default=None)
        if best:
            found.append(best[1])
        i += len(best[0]) if best else 1
    return ids, list(dict.fromkeys(found))


def _matcher():
    def work(text: pa.Array) -> pa.Array:
        got = [match(t) if t else ([], []) for t in text.to_pylist()]
        cols = [pa.array([",".join(x) or None for _, x in got], pa.string()), pa.array([",".join(x) or None for x, _ in got], pa.string()), pa.array([len(x) for x, _ in got], pa.int64())]
        return pa.StructArray.from_arrays(cols, ["licenses", "sentence_ids", "n_matched"])

    return work


def scan(docs: DataFrame) -> DataFrame:
    """Rows (doc_id, licenses, sentence_ids, n_matched), one for every row of docs, which needs doc_id and text.

    licenses and sentence_ids are joined by commas and null if there is none. Null and empty
    texts have none; a null doc_id and repeated rows are reported like any other; an empty table
    gives no rows; extra columns are ignored.
    """
    # only texts with a cue cross into Python
    slim = clear_names(docs, "doc_id", "text").select(F.col("doc_id").cast("long").alias("doc_id"), F.when(F.col("text").rlike(CUES), F.col("text")).alias("text"))
    found = slim.withColumn("found", text_udf(_matcher, "licenses string, sentence_ids string, n_matched long")(F.col("text")))
    return found.select("doc_id", "found.licenses", "found.sentence_ids", "found.n_matched")
