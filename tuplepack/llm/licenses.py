"""License scans: sparse TF-IDF cosine of headers and licence files to templates, then inheritance.

Each file's candidate passages become sparse TF-IDF vectors over the templates' terms: a licence file
as a whole, and in any file the lines around licence vocabulary, sentence by sentence, line by line
and as blocks of successive lines. The best cosine names the licence. Templates are full licence texts,
the notices of file headers and the tags of the SPDX list. A file without a licence of its own takes
the one of the nearest ancestor directory that has a licence file, found by joining the chain of its
ancestor paths with the licensed directories.
"""

from __future__ import annotations

import math
import re

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tuplepack.llm import _common as C

MIN_COSINE = 0.55

_GRANT = "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:"
_AS_IS = "THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."
_BSD = "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution."
_BSD_NAMES = "3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission."
_BSD_AS_IS = "THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."

#: Licence texts and the notices of file headers and licence files (fixed values of the licences).
TEMPLATES = {
    "MIT": [
        "Released under the MIT License.",
        "Licensed under the MIT License. See LICENSE in the project root for license information.",
        f"MIT License Copyright (c) {_GRANT} The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. {_AS_IS}",
        _GRANT,
    ],
    "Apache-2.0": [
        "Licensed under the Apache License, Version 2.0.",
        "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an AS IS BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
        "Apache License Version 2.0, January 2004 http://www.apache.org/licenses/ TERMS AND CONDITIONS FOR USE, REPRODUCTION, AND DISTRIBUTION 1. Definitions. License shall mean the terms and conditions for use, reproduction, and distribution as defined by Sections 1 through 9 of this document. Licensor shall mean the copyright owner or entity authorized by the copyright owner that is granting the License.",
    ],
    "GPL-3.0": [
        "This work is licensed under the GNU General Public License, version 3.",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details.",
        "GNU GENERAL PUBLIC LICENSE Version 3, 29 June 2007 Copyright (C) 2007 Free Software Foundation, Inc. Everyone is permitted to copy and distribute verbatim copies of this license document, but changing it is not allowed.",
    ],
    "GPL-2.0": [
        "This work is licensed under the GNU General Public License, version 2.",
        "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version.",
        "GNU GENERAL PUBLIC LICENSE Version 2, June 1991 Copyright (C) 1989, 1991 Free Software Foundation, Inc. Everyone is permitted to copy and distribute verbatim copies of this license document, but changing it is not allowed.",
    ],
    "LGPL-3.0": ["This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation; either version 3 of the License, or (at your option) any later version."],
    "LGPL-2.1": ["This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation; either version 2.1 of the License, or (at your option) any later version."],
    "AGPL-3.0": [
        "Licensed under the GNU Affero General Public License version 3.",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    ],
    "MPL-2.0": ["This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/."],
    "BSD-3-Clause": ["Licensed under the BSD 3-Clause License.", f"BSD 3-Clause License Copyright (c) All rights reserved. {_BSD} {_BSD_NAMES} {_BSD_AS_IS}", f"{_BSD} {_BSD_NAMES}"],
    "BSD-2-Clause": ["Licensed under the BSD 2-Clause License.", f"BSD 2-Clause License Copyright (c) All rights reserved. {_BSD} {_BSD_AS_IS}", _BSD],
    "ISC": ["Licensed under the ISC License.", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED AS IS AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS."],
    "Zlib": ["This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions: The origin of this software must not be misrepresented; you must not claim that you wrote the original software."],
    "BSL-1.0": ["Boost Software License - Version 1.0 - August 17th, 2003", "Distributed under the Boost Software License, Version 1.0. See accompanying file LICENSE or copy at http://www.boost.org/LICENSE"],
    "Unlicense": ["This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means."],
    "EPL-2.0": ["This program and the accompanying materials are made available under the terms of the Eclipse Public License 2.0 which is available at https://www.eclipse.org/legal/epl-2.0."],
    "CC-BY-4.0": ["This work is licensed under a Creative Commons Attribution 4.0 International License.", "Licensed under CC BY 4.0."],
    "CC-BY-SA-4.0": ["This work is licensed under a Creative Commons Attribution ShareAlike 4.0 International License.", "Licensed under CC BY-SA 4.0."],
    "CC-BY-NC-4.0": ["This work is licensed under a Creative Commons Attribution NonCommercial 4.0 International License.", "Licensed under CC BY-NC 4.0."],
    "CC0-1.0": ["To the extent possible under law, the author has waived all copyright and related rights. CC0 1.0 Universal."],
    "Proprietary": ["All rights reserved.", "Copyright. All rights reserved. Unauthorized copying of this file is strictly prohibited."],
}
for _name, _texts in TEMPLATES.items():
    _texts.append(f"SPDX-License-Identifier: {_name}")
_TERM = re.compile(r"[a-z]+|\d+(?:\.\d+)*")
_CUE = re.compile(r"licen[sc]e|copyright|all rights reserved|permission is hereby|redistribut|creative commons|\bcc0|\bcc[ -]by|public domain|spdx", re.I)
_SPDX = re.compile(r"SPDX-License-Identifier:\s*[A-Za-z0-9.+-]+")
LICENCE_FILE = r"(?i)^(licen[sc]e|copying|unlicense|notice)([-._].*)?$"
#: Lines of the blocks that begin at a cue.
AROUND = (3, 12, 30)


def terms(text: str) -> list[str]:
    return [t[:-2] if t.endswith(".0") and len(t) > 2 else t for t in _TERM.findall(text.lower())]


class Templates:
    """Unit TF-IDF vectors of the templates, with an inverted index by term."""

    def __init__(self, templates: dict = TEMPLATES):
        docs = [(name, terms(t)) for name, texts in templates.items() for t in texts]
        df: dict[str, int] = {}
        for _, ts in docs:
            for t in set(ts):
                df[t] = df.get(t, 0) + 1
        self.idf = {t: math.log((1 + len(docs)) / (1 + n)) + 1 for t, n in df.items()}
        self.unseen = math.log(1 + len(docs)) + 1
        self.names = [n for n, _ in docs]
        self.index: dict[str, list[tuple[int, float]]] = {}
        self.lengths = [len(ts) for _, ts in docs]
        for k, (_, ts) in enumerate(docs):
            for t, w in self._unit(ts).items():
                self.index.setdefault(t, []).append((k, w))

    def _unit(self, ts: list[str]) -> dict[str, float]:
        v: dict[str, float] = {}
        for t in ts:
            v[t] = v.get(t, 0.0) + self.idf.get(t, self.unseen)
        norm = math.sqrt(sum(x * x for x in v.values())) or 1.0
        return {t: x / norm for t, x in v.items()}

    def best(self, text: str) -> tuple[str | None, float]:
        """The template closest to a passage, and the cosine; ties go to the earlier template."""
        scores: dict[int, float] = {}
        for t, w in self._unit(terms(text)).items():
            for k, u in self.index.get(t, ()):
                scores[k] = scores.get(k, 0.0) + w * u
        if not scores:
            return None, 0.0
        k = min(scores, key=lambda i: (-round(scores[i], 9), i))
        return self.names[k], scores[k]

    def scan(self, text: str | None, licence_file: bool = False) -> tuple[str | None, float, str | None]:
        """(licence, cosine, passage) of the best passage of a whole file at or above MIN_COSINE, else nulls."""
        if not text:
            return None, 0.0, None
        passages = [text] if licence_file else []
        if _CUE.search(text):
            passages += [m[0] for m in _SPDX.finditer(text)]
            lines, reach = text.split("\n"), [-1] * len(AROUND)
            for i, line in enumerate(lines):
                if _CUE.search(line):
                    passages += [p for p in re.split(r"(?<=[.!?])\s+(?=[A-Z])", line) if _CUE.search(p)]
                    passages.append(line)
                    for k, n in enumerate(AROUND):
                        if i > reach[k] - n // 2:  # blocks overlap by half, so a file of cues stays linear
                            passages.append("\n".join(lines[i : i + n]))
                            reach[k] = i + n
        got = [(*self.best(p), p) for p in dict.fromkeys(passages)]
        name, cosine, passage = max(got, key=lambda x: x[1], default=(None, 0.0, None))
        return (name, min(1.0, cosine), passage) if cosine >= MIN_COSINE else (None, min(1.0, cosine), None)


def scan_files(files: DataFrame, path: str = "path", text: str = "text", templates: dict = TEMPLATES) -> DataFrame:
    """``files`` (other columns kept but the text) with own_license, cosine and passage of each whole text.

    Null and empty texts have no licence and cosine 0; a null path is no licence file; repeated rows are
    treated alike; where a column has the name of a new one, the new one gets an underscore; an empty table gives no rows.
    """
    keep = [c for c in files.columns if c != text]
    src = files.select(*[F.col(f"`{c}`") for c in keep], F.coalesce(_is_licence(path), F.lit(False)).alias("__lf"), F.col(f"`{text}`").alias("__text"))
    schema = T.StructType([*(files.schema[c] for c in keep), *[T.StructField(C.fresh(c, keep), t) for c, t in (("own_license", T.StringType()), ("cosine", T.DoubleType()), ("passage", T.StringType()))]])

    def run(it):
        model = Templates(templates)
        for b in C.batches(it):
            rows = [model.scan(t, lf) for lf, t in zip(b.column(len(keep)).to_pylist(), b.column(len(keep) + 1).to_pylist())]
            cols = list(zip(*rows)) or [[]] * 3
            yield pa.RecordBatch.from_arrays([*b.columns[: len(keep)], pa.array(cols[0], pa.string()), pa.array(cols[1], pa.float64()), pa.array(cols[2], pa.string())], names=schema.names)

    return src.mapInArrow(run, schema)


def _is_licence(path: str):
    return F.regexp_like(F.element_at(F.split(F.col(f"`{path}`"), "/"), -1), F.lit(LICENCE_FILE))


def inherit(scanned: DataFrame, path: str = "path", own: str = "own_license", cosine: str = "cosine") -> DataFrame:
    """``scanned`` with license and inherited_from: its own, else that of the nearest ancestor's licence file.

    Paths may be absolute or relative ('' is the folder of a relative path without a slash) and of any
    depth. Directories that hold licence files are few against files: ancestors are distinct directories, so
    the join is between directory tables, and files meet their directory's result once. Files with a null
    path inherit nothing; columns of any name pass through.
    """
    names = scanned.columns
    p, mine = F.col(f"`{path}`"), F.col(f"`{own}`")
    folder = F.when(p.contains("/"), F.regexp_replace(p, "/[^/]*$", "")).otherwise(F.lit(""))
    table = C.settle(scanned.select(F.struct(*[F.col(f"`{c}`") for c in names]).alias("row"), p.alias("path"), mine.alias("own"), F.col(f"`{cosine}`").alias("cosine"), F.when(p.isNotNull(), folder).alias("folder"), F.when(p.startswith("/"), F.lit("/")).otherwise(F.lit("")).alias("top"), _is_licence(path).alias("lf")))
    licensed = table.where("lf and own is not null").groupBy("top", F.col("folder").alias("dir")).agg(F.min_by("own", F.struct(-F.col("cosine"), "path", "own")).alias("license"))
    # all prefixes of a folder, itself and the root first
    parts = F.split("folder", "/")
    prefixes = F.transform(F.sequence(F.lit(0), F.size(parts)), lambda up: F.array_join(F.slice(parts, F.lit(1), F.size(parts) - up), "/"))
    dirs = table.where("own is null and path is not null").select("top", "folder").distinct()
    chain = dirs.select("top", "folder", F.posexplode(F.array_distinct(prefixes)).alias("up", "dir"))
    nearest = chain.join(licensed, ["top", "dir"]).groupBy("top", "folder").agg(F.min(F.struct("up", "license", "dir")).alias("found")).select("top", "folder", "found.license", "found.dir")
    lacking = F.col("own").isNull() & F.col("path").isNotNull()
    heirs = table.where(lacking).join(C.settle(nearest), ["top", "folder"], "left").select("row", "license", "dir")
    others = table.where(~lacking).select("row", F.col("own").alias("license"), F.lit(None).cast("string").alias("dir"))
    return heirs.unionByName(others).select("row.*", F.col("license").alias(C.fresh("license", names)), F.col("dir").alias(C.fresh("inherited_from", names)))


def op7_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document as a file: ten to a folder, a hundred folders to a project; the first of each is its licence file."""
    docs = C.read_table(spark, sf_dir, "documents")
    project, folder = F.floor(F.col("doc_id") / 1000), F.floor(F.col("doc_id") / 10)
    at = F.concat(F.lit("/corpus/p"), project)
    path = (
        F.when(F.col("doc_id") == project * 1000, F.concat(at, F.lit("/LICENSE-"), F.col("doc_id")))
        .when(F.col("doc_id") == folder * 10, F.concat(at, F.lit("/f"), folder, F.lit("/LICENSE-"), F.col("doc_id")))
        .otherwise(F.concat(at, F.lit("/f"), folder, F.lit("/file-"), F.col("doc_id"), F.lit(".txt")))
    )
    files = docs.select("doc_id", path.alias("path"), "text")
    return inherit(scan_files(files)).select("doc_id", "path", "own_license", "cosine", "license", "inherited_from")
