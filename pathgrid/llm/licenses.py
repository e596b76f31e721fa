"""Licence scans: Dice coefficient over word bigrams, in DataFrame operations only.

Texts and licence templates are normalised to lower-case words of a-z and 0-9. Compared are each sentence or
line of a text, those of them that may belong to a licence taken together, the whole text, and windows of a
template's length, wherever lines and sentences end: each bigram of a template that holds a cue word is a seed, and
where it occurs the window stands as the template would. Dice of sets
of a and b bigrams is at most 2 min(a, b) / (a + b), so only templates of fitting size are compared. A match
holds more than threshold / (2 - threshold) of a template's bigrams; the cue words of a template are chosen so
that fewer of its bigrams are free of them, so a part without any cue word cannot match and is skipped.

Nothing is joined or shuffled. Defined results: null and empty texts have no licence; ties go to the first
template by name; parts of fewer than two words match nothing.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

THRESHOLD = 0.7

#: Public licence notices and short licence texts.
TEMPLATES = {
    "0BSD": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted.",
    "AGPL-3.0-notice": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "Apache-2.0": "Licensed under the Apache License, Version 2.0.",
    "Apache-2.0-notice": 'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.',
    "BSD-2-Clause": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.",
    "BSD-line": "Released under the BSD License.",
    "CC-BY-4.0": "Licensed under CC BY 4.0.",
    "CC-BY-NC-4.0": "Licensed under CC BY-NC 4.0.",
    "CC-BY-SA-4.0": "Licensed under CC BY-SA 4.0.",
    "CC0-1.0": "To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work.",
    "GPL-2.0-notice": "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version.",
    "GPL-3.0": "This work is licensed under the GNU General Public License, version 3.",
    "GPL-3.0-notice": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "ISC": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    "LGPL-3.0": "This work is licensed under the GNU Lesser General Public License, version 3.",
    "MIT": "Released under the MIT License.",
    "MIT-text": 'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.',
    "MPL-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
    "Unlicense": "This is free and unencumbered software released into the public domain.",
}


def words(text: str) -> list[str]:
    return re.sub("[^a-z0-9]+", " ", text.lower()).split()


def bigrams(text: str) -> list[str]:
    w = words(text)
    return list(dict.fromkeys(f"{a} {b}" for a, b in zip(w, w[1:], strict=False)))


def cue_words(templates: dict[str, str], threshold: float) -> list[str]:
    """Words such that each template has at most threshold / (2 - threshold) of its bigrams free of them.

    Longer words first, as these are rarer; words chosen for one template serve the others.
    """
    chosen: set[str] = set()
    for _, text in sorted(templates.items(), key=lambda t: len(t[1])):
        pairs = [b.split() for b in bigrams(text)]
        need = len(pairs) * threshold / (2 - threshold)
        free = [p for p in pairs if not chosen & set(p)]
        while free and len(free) >= need - 1e-9:
            left = {w for p in free for w in p}
            word = max(left, key=lambda w: (len(w), w))
            chosen.add(word)
            free = [p for p in free if word not in p]
    return sorted(chosen)


def seeds_of(templates: dict[str, str], sets: dict[str, list[str]], threshold: float) -> list[tuple[str, int, int]]:
    """(bigram, words of the template, position in it) of the bigrams with a cue word. A match holds one of them."""
    cues = set(cue_words({k: templates[k] for k in sets}, threshold))
    out = []
    for name in sets:
        w = words(templates[name])
        out += [(f"{a} {b}", len(w), q) for q, (a, b) in enumerate(zip(w, w[1:], strict=False)) if a in cues or b in cues]
    return sorted(set(out))


def _quoted(items: list[str]) -> str:
    return "array(" + ", ".join(f"'{x}'" for x in items) + ")"


def scan_licenses(docs: DataFrame, templates: dict[str, str] | None = None, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, license (best template, null if none reaches the threshold), dice (6 digits), and matches: the
    best templates of the matched parts, each once, in order of the parts."""
    templates = templates if templates is not None else TEMPLATES
    sets = {k: bigrams(v) for k, v in sorted(templates.items())}
    sets = {k: v for k, v in sets.items() if v}
    cues = "|".join(cue_words({k: templates[k] for k in sets}, threshold))
    cue = f"(^|[^a-z0-9])({cues})([^a-z0-9]|$)"
    # alternatives fit for DuckDB as well: no look-around
    low = "lower(coalesce(text, ''))"
    table = "array(" + ", ".join(f"named_struct('name', '{k}', 'n', {len(v)}, 'set', {_quoted(v)})" for k, v in sets.items()) + ")"
    least, most = min(map(len, sets.values())), max(map(len, sets.values()))
    r = threshold / (2 - threshold)
    pairs = """array_distinct(transform(sequence(1, greatest(1, size(w) - 1)), i -> concat(w[i - 1], ' ', coalesce(get(w, i), ''))))"""
    normal = "split(trim(regexp_replace(p, '[^a-z0-9]+', ' ')), ' ')"
    fits = f"size(w) >= 2 AND size(w) - 1 >= {least * r - 1e-9!r}D"
    dice = "round(2.0D * size(array_intersect(b, t.set)) / (size(b) + t.n), 6)"
    sized = f"filter({table}, t -> size(b) >= t.n * {r!r}D - 1e-9D AND size(b) <= t.n / {r!r}D + 1e-9D)"
    best = f"array_max(transform({sized}, t -> named_struct('dice', {dice}, 'rank', -array_position({_quoted(list(sets))}, t.name), 'name', t.name)))"
    of_part = f"get(transform(filter(transform(array({normal}), w -> IF({fits}, {pairs}, CAST(array() AS array<string>))), b -> size(b) <= {most / r + 1!r}D), b -> IF(size(b) = 0, NULL, {best})), 0)"
    scored = docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"]).select("doc_id", F.expr(low).alias("__low"))
    seeds = seeds_of(templates, sets, threshold)
    seed_table = "array(" + ", ".join(f"named_struct('pair', '{b}', 'n', {n}, 'q', {q})" for b, n, q in seeds) + ")"
    pairs_of = "transform(sequence(1, greatest(1, size(v) - 1)), i -> concat(v[i - 1], ' ', coalesce(get(v, i), '')))"
    hits = f"filter(transform({pairs_of}, (x, i) -> named_struct('x', x, 'i', i)), h -> array_contains({_quoted(sorted({b for b, _, _ in seeds}))}, h.x))"
    places = f"array_distinct(flatten(transform({hits}, h -> transform(filter({seed_table}, s -> s.pair = h.x), s -> named_struct('at', greatest(0, h.i - s.q), 'n', s.n)))))"
    windows = f"transform(array(split(trim(regexp_replace(__low, '[^a-z0-9]+', ' ')), ' ')), v -> transform({places}, w -> array_join(slice(v, w.at + 1, w.n), ' ')))[0]" if seeds else "CAST(array() AS array<string>)"
    hinted = scored.select("doc_id", F.expr(f"IF(__low RLIKE '{cue}', filter(split(__low, '\\n|[.!?;] +'), p -> p RLIKE '{cue}'), CAST(array() AS array<string>))").alias("__parts"), "__low")
    whole = f"IF(size(__parts) > 0, concat(array(__low), {windows}), CAST(array() AS array<string>))"
    parts = hinted.select("doc_id", F.expr(f"concat(__parts, IF(size(__parts) > 1, array(array_join(__parts, ' ')), CAST(array() AS array<string>)), {whole})").alias("__parts"))
    found = parts.select("doc_id", F.expr(f"filter(transform(__parts, p -> {of_part}), m -> m.dice >= {threshold})").alias("__found"))
    top = F.expr("array_max(__found)")
    return found.select("doc_id", top["name"].alias("license"), top["dice"].alias("dice"), F.expr("array_join(array_distinct(transform(__found, m -> m.name)), ',')").alias("matches"))


def brute_force(text: str | None, templates: dict[str, str] | None = None, threshold: float = THRESHOLD) -> tuple[str | None, float | None]:
    """The same for one text without cue words, seeds or size bounds, for tests: every line or sentence, the whole text,
    and every window of a template's length against that template."""
    templates = templates if templates is not None else TEMPLATES
    low = (text or "").lower()
    w = words(low)
    best: tuple[float, int, str] | None = None
    for i, (name, t) in enumerate(sorted(templates.items())):
        s, n = set(bigrams(t)), len(words(t))
        parts = [*re.split(r"\n|[.!?;] +", low), low, *(" ".join(w[p : p + n]) for p in range(max(1, len(w) - n + 1)))]
        for p in parts:
            b = set(bigrams(p))
            d = round(2 * len(b & s) / (len(b) + len(s)), 6) if b and s else 0.0
            if d >= threshold and (best is None or (d, -i) > best[:2]):
                best = (d, -i, name)
    return (best[2], best[0]) if best else (None, None)
