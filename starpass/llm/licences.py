"""Licence scans: a trained classifier of paragraphs by family, confirmed against templates.

The classifier is a multinomial logistic regression over sparse word n-grams, fitted on the driver from the templates below with
seeded changes to their words, and from paragraphs of other kinds that share their words. Its temperature is set on examples that
the fit has not seen, so that the probability of the class "unknown" can be trusted. A prediction counts only if enough of a
template's word pairs of that family are in the paragraph. Scoring uses DataFrame functions alone: weights lie in buckets of a literal
array by the n-gram's hash, so that a look-up costs the same however many there are.

A paragraph is scored if it holds the needed share of some template's word pairs; no other could be confirmed. Paragraphs are looked at
only in texts that hold the share as a whole: a paragraph's pairs are among its text's, so none is missed.

Each line is a paragraph; the lines of a block between blank ones are also scored together, so that hard-wrapped notices are found. A block
that is confirmed by more word pairs than any of its lines counts, and lines with a smaller share than its own, being cuts of it, do not. Paragraphs that all versions of the BSD, GPL or LGPL share are of the family BSD,
GPL or LGPL; what is their own tells versions apart.

Edge cases: a null or empty text has one empty paragraph and no licence; very long texts are split like others; repeated rows are scanned
each; an empty table gives no rows; columns other than the id and the text are not read.
"""

from __future__ import annotations

import json
import re
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

UNKNOWN = "unknown"
#: Sentences of public licences and of the notices that name them.
TEMPLATES: dict[str, tuple[str, ...]] = {
    "MIT": (
        "Released under the MIT License.",
        "Licensed under the MIT license.",
        "The MIT License (MIT)",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files, to deal in the Software without restriction",
        "THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:",
        "The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
        "THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.",
    ),
    "ISC": (
        "ISC License",
        "Licensed under the ISC License.",
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
        "THE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.",
    ),
    "Apache-2.0": (
        "Licensed under the Apache License, Version 2.0.",
        "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License.",
        "You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0",
        "Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS",
        "Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
        "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
        "Grant of Copyright License. Subject to the terms and conditions of this License, each Contributor hereby grants to You a perpetual, worldwide, non-exclusive, no-charge, royalty-free, irrevocable copyright license to reproduce, prepare Derivative Works of, publicly display, publicly perform, sublicense, and distribute the Work and such Derivative Works in Source or Object form.",
    ),
    "GPL": (
        "You should have received a copy of the GNU General Public License along with this program.",
        "This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details.",
        "You should have received a copy of the GNU General Public License along with this program. If not, see <https://www.gnu.org/licenses/>.",
        "You should have received a copy of the GNU General Public License along with this program; if not, write to the Free Software Foundation, Inc., 51 Franklin Street, Fifth Floor, Boston, MA 02110-1301 USA.",
    ),
    "LGPL": (
        "You should have received a copy of the GNU Lesser General Public License along with this library.",
        "This library is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU Lesser General Public License for more details.",
    ),
    "GPL-2.0": (
        "This work is licensed under the GNU General Public License, version 2.",
        "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version.",
    ),
    "GPL-3.0": (
        "This work is licensed under the GNU General Public License, version 3.",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or any later version.",
    ),
    "LGPL-2.1": (
        "This library is licensed under the GNU Lesser General Public License, version 2.1.",
        "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation; either version 2.1 of the License, or (at your option) any later version.",
    ),
    "LGPL-3.0": (
        "This library is licensed under the GNU Lesser General Public License, version 3.",
    ),
    "AGPL-3.0": (
        "Licensed under the GNU Affero General Public License, version 3.",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
        "You should have received a copy of the GNU Affero General Public License along with this program. If not, see <https://www.gnu.org/licenses/>.",
    ),
    "BSD": (
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:",
        "Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.",
        "Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.",
        "THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE.",
    ),
    "BSD-2-Clause": ("Licensed under the BSD 2-Clause License.", "BSD 2-Clause \"Simplified\" License"),
    "BSD-3-Clause": (
        "Licensed under the BSD 3-Clause License.",
        "BSD 3-Clause \"New\" or \"Revised\" License",
        "Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.",
    ),
    "MPL-2.0": (
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.",
        "Licensed under the Mozilla Public License 2.0.",
    ),
    "EPL-2.0": (
        "Licensed under the Eclipse Public License 2.0.",
        "This program and the accompanying materials are made available under the terms of the Eclipse Public License 2.0 which is available at https://www.eclipse.org/legal/epl-2.0",
    ),
    "BSL-1.0": (
        "Boost Software License - Version 1.0 - August 17th, 2003",
        "Distributed under the Boost Software License, Version 1.0. (See accompanying file LICENSE_1_0.txt or copy at http://www.boost.org/LICENSE_1_0.txt)",
        "Permission is hereby granted, free of charge, to any person or organization obtaining a copy of the software and accompanying documentation covered by this license (the \"Software\") to use, reproduce, display, distribute, execute, and transmit the Software, and to prepare derivative works of the Software, and to permit third-parties to whom the Software is furnished to do so, all subject to the following:",
    ),
    "Zlib": (
        "Licensed under the zlib License.",
        "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software.",
        "Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions:",
        "The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required.",
        "Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software.",
    ),
    "Unlicense": (
        "This is free and unencumbered software released into the public domain.",
        "Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
        "In jurisdictions that recognize copyright laws, the author or authors of this software dedicate any and all copyright interest in the software to the public domain. We make this dedication for the benefit of the public at large and to the detriment of our heirs and successors.",
    ),
    "CC0-1.0": (
        "Licensed under CC0 1.0 Universal.",
        "To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work.",
        "Creative Commons Zero v1.0 Universal public domain dedication",
    ),
    "CC-BY-NC-4.0": ("Licensed under CC BY-NC 4.0.", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License."),
    "CC-BY-4.0": ("Licensed under CC BY 4.0.", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
    "CC-BY-SA-4.0": ("Licensed under CC BY-SA 4.0.", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License."),
    "WTFPL": ("Everyone is permitted to copy and distribute verbatim or modified copies of this license document, and changing it is allowed as long as the name is changed.",),
}
#: Paragraphs that use such words for other ends.
OTHERS = (
    "All rights reserved.", "Copyright notices appear on the first page of the report.", "You need a driving license to rent a car in this country.",
    "The license plate of the car was found near the river.", "Software is provided to every school in the district, free of charge.", "The terms of the agreement were not published.",
    "He was granted permission to use the library after hours.", "The public library opens at nine and closes at five.", "The foundation gave a general statement about the program.",
    "A new version of the program will be released next week.", "The restaurant lost its license to sell wine.", "This work is the result of ten years of study.",
    "The weather is nice and the software is slow.", "The author of this book lives by the sea and writes in the morning.", "Copyright 2020 by the authors and their publisher.",
    "Version 2 of the software was available to the public in August.", "The notice on the door said that the shop was closed for the holidays.", "In no event will the museum open before noon.",
    "Conditions in the mountains were worse than expected.", "The source of the river is in the north.", "Either way, the committee will publish its list of members.",
)
#: Lines without words, such as empty ones or those of a comment's frame, part blocks of wrapped lines.
BLANK_LINES = "\n(?:[^A-Za-z0-9\n]*\n)+"
LEAST_SHARE = 0.6
LEAST_PROBABILITY = 0.5


def words_of(text: str) -> list[str]:
    return [w for w in re.split("[^a-z0-9]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in text)) if w]


def grams_of(words: list[str]) -> list[str]:
    return sorted({*words, *(f"{a} {b}" for a, b in zip(words, words[1:], strict=False))})


def pairs_of(words: list[str]) -> list[str]:
    return sorted({f"{a} {b}" for a, b in zip(words, words[1:], strict=False)})


@dataclass(frozen=True)
class LicenceModel:
    families: tuple[str, ...]  # the last is UNKNOWN
    weights: dict[str, tuple[float, ...]]
    bias: tuple[float, ...]
    temperature: float

    def probabilities(self, text: str) -> np.ndarray:
        """The same in plain Python, for tests."""
        score = np.sum([self.bias, *(self.weights[g] for g in grams_of(words_of(text)) if g in self.weights)], axis=0)
        e = np.exp((score - score.max()) / self.temperature)
        return e / e.sum()


@lru_cache(maxsize=1)
def fit(seed: int = 11, copies: int = 24, rounds: int = 100) -> LicenceModel:
    """Fit on changed copies of the templates and of other paragraphs; a quarter of the copies sets the temperature."""
    families = (*TEMPLATES, UNKNOWN)
    rng = np.random.default_rng(seed)
    filler = sorted({w for t in OTHERS for w in words_of(t)} | {w for f in TEMPLATES.values() for t in f for w in words_of(t)})
    examples: list[tuple[list[str], int]] = []
    for k, family in enumerate(families):
        for t in TEMPLATES.get(family, OTHERS):
            words = words_of(t)
            for n in range(copies):
                kept = [w for w in words if n == 0 or rng.random() > 0.08]
                if n % 3 == 1:
                    kept += [filler[i] for i in rng.integers(len(filler), size=int(rng.integers(1, 6)))]
                examples.append((grams_of(kept), k))
    for _ in range(6 * copies):  # words of all kinds in no order
        examples.append((grams_of([filler[i] for i in rng.integers(len(filler), size=int(rng.integers(1, 14)))]), len(families) - 1))
    names = sorted({g for f in (*TEMPLATES.values(), OTHERS) for t in f for g in grams_of(words_of(t))})
    place = {g: i for i, g in enumerate(names)}
    x = np.zeros((len(examples), len(names) + 1), np.float32)
    for r, (grams, _) in enumerate(examples):
        x[r, [place[g] for g in grams if g in place]] = 1
    x[:, -1] = 1
    y = np.array([k for _, k in examples])
    test = rng.random(len(y)) < 0.25
    target = np.eye(len(families), dtype=np.float32)[y]
    share = (1 / np.bincount(y[~test], minlength=len(families))[y] / len(families)).astype(np.float32)
    w, squares = np.zeros((x.shape[1], len(families)), np.float32), np.full((x.shape[1], len(families)), 1e-12, np.float32)
    fitted, wanted, weigh = x[~test], target[~test], share[~test, None]

    def softmax(s: np.ndarray) -> np.ndarray:
        e = np.exp(s - s.max(axis=1, keepdims=True))
        return e / e.sum(axis=1, keepdims=True)

    for _ in range(rounds):
        g = fitted.T @ ((softmax(fitted @ w) - wanted) * weigh) + np.float32(1e-5) * w
        squares += g * g
        w -= np.float32(0.5) * g / np.sqrt(squares)
    scores = x[test] @ w
    loss = {t: -np.log(np.maximum(softmax(scores / t)[np.arange(int(test.sum())), y[test]], 1e-12)).mean() for t in np.geomspace(0.25, 4, 33)}
    temperature = float(min(loss, key=lambda t: loss[t]))
    weights = {g: tuple(round(float(v), 4) for v in w[i]) for g, i in place.items()}
    return LicenceModel(families, weights, tuple(round(float(v), 4) for v in w[-1]), temperature)


# -- scanning


def _words(paragraph: Column) -> Column:
    return F.filter(F.split(F.translate(paragraph, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), "[^a-z0-9]+", -1), lambda w: w != "")


def _neighbours(words: Column, join) -> Column:
    return F.zip_with(F.slice(words, F.lit(1), F.greatest(F.size(words) - 1, F.lit(0))), F.slice(words, F.lit(2), F.greatest(F.size(words), F.lit(1))), join)


def _pairs(words: Column) -> Column:
    return F.array_distinct(F.filter(_neighbours(words, lambda a, b: F.concat_ws(" ", a, b)), lambda p: p.isNotNull()))


def pair_hash(pair: str) -> int:
    """What Spark's xxhash64 gives for the two words of a pair."""
    import xxhash

    first, second = pair.split(" ")
    value = xxhash.xxh64_intdigest(second.encode(), xxhash.xxh64_intdigest(first.encode(), 42))
    return value - (1 << 64) if value >> 63 else value


def needed(pairs: list[str]) -> int:
    """The fewest of a template's pairs that are the share."""
    return next(k for k in range(len(pairs) + 1) if k / len(pairs) >= LEAST_SHARE)


def template_pairs() -> list[tuple[str, list[str]]]:
    return [(family, pairs_of(words_of(t))) for family, texts in TEMPLATES.items() for t in texts]


def _literal(rows: object, schema: str) -> Column:
    return F.from_json(F.lit(json.dumps(rows, separators=(",", ":"))), schema)


def _text_may_hold(words: Column) -> Column:
    """The hashes of word pairs of a text that templates have; each once."""
    every = sorted({pair_hash(p) for _, pairs in template_pairs() for p in pairs})
    return F.array_intersect(_neighbours(words, lambda a, b: F.xxhash64(a, b)), _literal(every, "array<bigint>"))


def _at_share(found: Column) -> Column:
    """Whether hashes of pairs are the needed share of some template."""
    listed = [{"need": needed(pairs), "pairs": [pair_hash(p) for p in pairs]} for _, pairs in template_pairs()]
    templates = _literal(listed, "array<struct<need:int,pairs:array<bigint>>>")
    return F.exists(templates, lambda t: (F.size(found) >= t["need"]) & (F.size(F.array_intersect(t["pairs"], found)) >= t["need"]))


def _buckets(entries: dict[str, object], schema: str) -> tuple[Column, int]:
    """A literal array of buckets by the hash of the key, each with the few entries (g, w) that fall into it, and the number of buckets."""
    import xxhash

    size = 1 << max(4, 2 * len(entries) - 1).bit_length()
    held: list[list[dict]] = [[] for _ in range(size)]
    for g, w in entries.items():
        held[xxhash.xxh64_intdigest(g.encode(), 42) % size].append({"g": g, "w": w})
    return _literal(held, f"array<array<struct<g:string,w:{schema}>>>"), size


def _looked_up(keys: Column, buckets: Column, size: int) -> Column:
    """What the literal holds for those keys that are in it."""
    found = F.transform(keys, lambda g: F.filter(F.get(buckets, F.pmod(F.xxhash64(g), F.lit(size)).cast("int")), lambda x: x["g"] == g))
    return F.transform(F.flatten(found), lambda x: x["w"])


def _let(value: Column, body) -> Column:
    """body(value), with the value computed once: inside a lambda Spark would else compute it wherever it is used."""
    return F.element_at(F.transform(F.array(value), body), 1)


def _scored(pair_grams: Column, words: Column, model: LicenceModel) -> Column:
    """Struct (family, probability, best: (share, matched)) of a paragraph. Templates and weights are literals of a size that no input changes."""
    grams = F.concat(F.array_distinct(words), pair_grams)  # pairs hold a blank, words none
    known = _looked_up(grams, *_buckets({g: list(w) for g, w in model.weights.items()}, "array<double>"))
    zero = F.array(*[F.lit(b) for b in model.bias])
    score = F.aggregate(known, zero, lambda acc, v: F.zip_with(acc, v, lambda a, b: a + b))

    def chosen(score: Column, top: Column) -> Column:
        weight = F.transform(score, lambda s: F.exp((s - top) / F.lit(model.temperature)))
        probability = F.lit(1.0) / F.aggregate(weight, F.lit(0.0), lambda a, b: a + b)
        family = F.element_at(F.array(*map(F.lit, model.families)), F.array_position(score, top).cast("int"))
        return _let(F.struct(family.alias("family"), probability.alias("probability")), lambda x: F.struct(x["family"].alias("family"), x["probability"].alias("probability"), _share(pair_grams, x["family"]).alias("best")))

    return _let(score, lambda s: _let(F.array_max(s), lambda top: chosen(s, top)))


def _share(pair_grams: Column, family: Column) -> Column:
    """The largest part of a template of the family, in word pairs, that is among the given pairs, and how many these are."""
    templates = _literal([{"family": name, "pairs": pairs} for name, pairs in template_pairs()], "array<struct<family:string,pairs:array<string>>>")
    matched = F.transform(F.filter(templates, lambda t: t["family"] == family), lambda t: F.struct(F.size(t["pairs"]).alias("n"), F.size(F.array_intersect(t["pairs"], pair_grams)).alias("matched")))
    best = F.array_max(F.transform(matched, lambda x: F.struct((x["matched"] / x["n"]).alias("share"), x["matched"].alias("matched"))))
    return F.coalesce(best, F.struct(F.lit(0.0).alias("share"), F.lit(0).alias("matched")))


def scan(docs: DataFrame, model: LicenceModel | None = None, *, id_col: str = "doc_id", text_col: str = "text", separator: str = "\n") -> DataFrame:
    """Per document: n_paragraphs, and `found`: (family, probability, share, confirmed) of each line at the share of a template, and of each block that counts. No shuffle."""
    model = model or fit()
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))

    def grams_in(w: Column) -> Column:
        return F.struct(w.alias("words"), _pairs(w).alias("pairs"), _text_may_hold(w).alias("held"))

    def judged(s: Column) -> Column:
        sure = (s["family"] != UNKNOWN) & (s["probability"] >= LEAST_PROBABILITY) & (s["best"]["share"] >= LEAST_SHARE)
        return F.struct(s["family"].alias("family"), s["probability"].alias("probability"), s["best"]["share"].alias("share"), s["best"]["matched"].alias("matched"), sure.alias("confirmed"))

    def found_in(paragraphs: Column) -> Column:
        grams = F.filter(F.transform(F.transform(paragraphs, _words), grams_in), lambda g: _at_share(g["held"]))
        return F.transform(F.transform(grams, lambda g: _scored(g["pairs"], g["words"], model)), judged)

    none = F.array().cast("array<string>")
    worded = rows.select("doc_id", "text", _words(F.col("text")).alias("words"))
    held = worded.select("doc_id", "text", _text_may_hold(F.col("words")).alias("held"))
    blocks = F.split("text", BLANK_LINES, -1) if separator == "\n" else F.array("text")
    parted = held.select("doc_id", F.size(F.split("text", separator, -1)).alias("n_paragraphs"), F.when(_at_share(F.col("held")), blocks).otherwise(none).alias("blocks"))
    lines = parted.select("doc_id", "n_paragraphs", F.transform("blocks", lambda b: F.struct(found_in(F.split(b, separator, -1)).alias("lines"), found_in(F.array(b) if separator == "\n" else none).alias("whole"))).alias("blocks"))

    def settled(b: Column) -> Column:
        sure = F.filter(b["lines"], lambda x: x["confirmed"])
        more = F.filter(b["whole"], lambda w: w["confirmed"] & (w["matched"] > F.coalesce(F.array_max(F.transform(sure, lambda x: x["matched"])), F.lit(0))))
        return F.concat(F.filter(b["lines"], lambda x: ~F.exists(more, lambda w: x["share"] < w["share"])), more)

    return lines.select("doc_id", "n_paragraphs", F.flatten(F.transform("blocks", settled)).alias("found"))


def licence_rows(docs: DataFrame, model: LicenceModel | None = None, **options) -> DataFrame:
    """Per document: doc_id, n_paragraphs, n_scored, n_confirmed, families (joined by commas), probability (the surest confirmed)."""
    sure = F.filter("found", lambda x: x["confirmed"])
    return scan(docs, model, **options).select(
        "doc_id", F.col("n_paragraphs").cast("long").alias("n_paragraphs"), F.size("found").cast("long").alias("n_scored"), F.size(sure).cast("long").alias("n_confirmed"),
        F.array_join(F.array_sort(F.array_distinct(F.transform(sure, lambda x: x["family"]))), ",").alias("families"),
        F.round(F.array_max(F.transform(sure, lambda x: x["probability"])), 6).alias("probability"),
    )
