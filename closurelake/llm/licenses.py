"""License scans by a trained paragraph classifier.

Paragraphs (lines between blank lines, and each line on its own) are described by sparse hashed word uni-, bi- and
trigrams. A multinomial logistic regression tells licence families from one another and from ``unknown``. It is
trained here on variants of the family templates below (words dropped, names and years filled in, text around them)
against paragraphs that no template explains, and its confidence is calibrated by a temperature fitted on variants
held out; pieces of templates are ``unknown``, whose confidence counts how often the comparison misses a family. All families are compared with every paragraph, and each one that is confirmed is reported: by an SPDX
identifier or by its name and version in one of the usual wordings (share 1), or by the share of a template's word
bigrams found in the paragraph, in order, of at least ``confirm``. The second way is only for
families that the classifier gives the chance of a confirmed one, takes the likeliest of families that differ in a few
words only, and none whose distinguishing words differ. A name that the text denies does not count. A paragraph without any of them is ``unknown``.

Only paragraphs with a word of the trade (a word that starts like licen, copyright, permission ..., or the short name of
a licence) are compared: every template and every name has one, so no confirmed match is lost.

Defined cases: null and empty text have no paragraph; a document may have several families, each reported once with
its best paragraph; repeated rows are scanned alike; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import random
import re
from dataclasses import dataclass

import numpy as np
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closurelake.llm.common import batch_of
from closurelake.runtime import ship_package

BUCKETS = 1 << 13
CONFIRM = 0.7
UNKNOWN = "unknown"
VARIANTS = 80
TEMPLATES: dict[str, tuple[str, ...]] = {
    "Apache-2.0": ("Licensed under the Apache License, Version 2.0", "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License", "SPDX-License-Identifier: Apache-2.0"),
    "MIT": ("Released under the MIT License", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files", "SPDX-License-Identifier: MIT"),
    "GPL-2.0": ("This work is licensed under the GNU General Public License, version 2", "SPDX-License-Identifier: GPL-2.0-only"),
    "GPL-3.0": ("This work is licensed under the GNU General Public License, version 3", "SPDX-License-Identifier: GPL-3.0-only"),
    "LGPL-3.0": ("This library is licensed under the GNU Lesser General Public License, version 3", "SPDX-License-Identifier: LGPL-3.0-only"),
    "AGPL-3.0": ("This program is licensed under the GNU Affero General Public License, version 3", "SPDX-License-Identifier: AGPL-3.0-only"),
    "BSD-3-Clause": ("Released under the BSD 3-Clause License", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. 3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission", "SPDX-License-Identifier: BSD-3-Clause"),
    "BSD-2-Clause": ("Released under the BSD 2-Clause License", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. THIS SOFTWARE IS PROVIDED", "SPDX-License-Identifier: BSD-2-Clause"),
    "LGPL-2.1": ("This library is licensed under the GNU Lesser General Public License, version 2.1", "SPDX-License-Identifier: LGPL-2.1-only"),
    "ISC": ("Released under the ISC License", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies", "SPDX-License-Identifier: ISC"),
    "EPL-2.0": ("This program and the accompanying materials are made available under the terms of the Eclipse Public License 2.0", "SPDX-License-Identifier: EPL-2.0"),
    "Unlicense": ("This is free and unencumbered software released into the public domain", "SPDX-License-Identifier: Unlicense"),
    "MPL-2.0": ("This Source Code Form is subject to the terms of the Mozilla Public License, version 2.0", "SPDX-License-Identifier: MPL-2.0"),
    "CC-BY-4.0": ("Licensed under CC BY 4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License"),
    "CC-BY-SA-4.0": ("Licensed under CC BY-SA 4.0", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License"),
    "CC-BY-NC-4.0": ("Licensed under CC BY-NC 4.0", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License"),
    "CC0-1.0": ("Dedicated to the public domain under CC0 1.0 Universal", "SPDX-License-Identifier: CC0-1.0"),
    "proprietary": ("Copyright, all rights reserved. Unauthorized copying of this file is strictly prohibited",),
}
#: Paragraphs of the trade that name no family.
OTHERS = (
    "see the license file for details", "you need a license to drive a car", "the licence fee was raised again this year", "permission to speak was granted to the member",
    "copyright law differs between countries", "the software license market grew in version 2 of the report", "without warranty claims may be refused", "released under pressure from the public",
    "redistribution of income is debated", "license plates of the general public", "this work is published in version 3", "licensed teachers may apply", "the foundation gave its permission", "rights are reserved for members only",
)
_TRADE = re.compile(r"licen[cs]|copyright|permission|redistribut|public domain|spdx|creative commons|\bcc[ -]?(?:by|0|zero)\b|gpl|\bapache|\bmpl\b|\bbsd\b|\bepl\b|\bisc\b|unencumbered|unlicense", re.IGNORECASE)


def _gnu(name: str, short: str, version: str) -> str:
    number = rf"{version}(?:\.0)?"
    return rf"\bgnu {name} licen[cs]es?(?: gn?u?{short})?(?: as published by the free software foundation(?: inc)?)?(?: either)?(?: under)?(?: version| v| versions)? {number} |\bversion {number} of the gnu {name} licen[cs]e|(?<!\w){short} ?(?:version |v )?{number} |(?<!\w){short}v {number} "


def _cc(long: str, short: str) -> str:
    return rf"\bcreative commons attribution{long} (?:licen[cs]e )?(?:version |v )?4\.0 |\bcc by{short} (?:version |v )?4\.0 |creativecommons org licenses by{short} 4\.0 "


#: The usual names with their versions, over words separated by single spaces.
NAMES = {
    "Apache-2.0": r"\bapache (?:software )?(?:licen[cs]e )?(?:version |v )?2(?:\.0)? |\bapache org licenses licen[cs]e 2\.0 ",
    "MIT": r"\bmit licen[cs]ed? |\bmit x 11 licen[cs]e |\b(?:mit expat|expat) licen[cs]e |\bopensource org licenses mit ",
    "GPL-2.0": _gnu("general public", "gpl", "2"),
    "GPL-3.0": _gnu("general public", "gpl", "3"),
    "LGPL-3.0": _gnu("lesser general public", "lgpl", "3"),
    "AGPL-3.0": _gnu("affero general public", "agpl", "3"),
    "BSD-3-Clause": r"\b(?:bsd 3 clause|3 clause bsd|three clause bsd|bsd three clause|new bsd licen[cs]e|modified bsd licen[cs]e|revised bsd licen[cs]e)\b",
    "BSD-2-Clause": r"\b(?:bsd 2 clause|2 clause bsd|two clause bsd|bsd two clause|simplified bsd licen[cs]e|freebsd licen[cs]e)\b",
    "LGPL-2.1": _gnu("lesser general public", "lgpl", r"2\.1"),
    "ISC": r"\bisc licen[cs]ed? |\bopensource org licenses isc ",
    "EPL-2.0": r"\beclipse public licen[cs]e (?:epl )?(?: ?version |v )?2(?:\.0)? |\bepl (?:version |v )?2(?:\.0)? ",
    "Unlicense": r"\bthe unlicense |\bunlicense org ",
    "MPL-2.0": r"\bmozilla public licen[cs]e (?:mpl )?(?:version |v )?2(?:\.0)? |\bmpl (?:version |v )?2(?:\.0)? |\bmplv 2(?:\.0)? ",
    "CC-BY-4.0": _cc("", ""),
    "CC-BY-SA-4.0": _cc(" share ?alike", " sa"),
    "CC-BY-NC-4.0": _cc(" non ?commercial", " nc"),
    "CC0-1.0": r"\bcc 0 (?:1\.0|universal|licen[cs]e|public domain)|\bcc zero |\bcreative commons (?:zero|cc 0)|\bpublicdomain zero 1\.0 ",
    "proprietary": r"\bproprietary and confidential |\bunauthorized (?:copying|use|reproduction|distribution)(?: \w+){0,12} (?:strictly )?prohibited |\bproprietary licen[cs]e ",
}
_NAMES = {f: re.compile(x) for f, x in NAMES.items()}
_IDS = {f.lower(): f for f in NAMES if f != "proprietary"} | {f"{f.lower()}{x}": f for f in NAMES if "GPL" in f for x in ("+", "-only", "-or-later")}
_EXPRESSION = re.compile(r"(?:spdx-license-identifier|\blicen[cs]es?)[\"']?\s*[:=]\s*[\"'(]*([\w.+-]+[)\"']*(?:\s+(?:or|and|with)\s+\(*[\w.+-]+[)\"']*)*)", re.IGNORECASE)
_BARE_ID = re.compile(r"(?<![\w.-])(?:" + "|".join(sorted((re.escape(x) for x in _IDS if x != "mit"), key=len, reverse=True)) + r")(?![\w+-])", re.IGNORECASE)
#: Families that differ from one another in a few words, and these words.
_GROUPS = {f: "gnu" if "GPL" in f else "cc" if f.startswith("CC-") else "bsd" if f.startswith("BSD-") else f for f in NAMES}
#: A name behind one of these words, at most three words before it, names no licence of the text.
_DENIED = re.compile(r"\b(?:not|never|no longer|isn t|aren t)(?: \w+){0,3} $")
_TELLING = (("lesser", "lgpl", "library"), ("affero", "agpl"), ("sa", "sharealike", "alike"), ("nc", "noncommercial", "commercial"), ("nd", "noderivatives", "noderivs", "derivatives"))
_WORD = re.compile(r"[a-z]+|\d+(?:\.\d+)*")


def words_of(paragraph: str) -> list[str]:
    return _WORD.findall(paragraph.lower())


def paragraphs(text: str) -> list[tuple[str, bool]]:
    """Lines of the trade, and after them the whole block between blank lines (marked) if it has more lines."""
    out = []
    for block in re.split(r"\n\s*\n", text):
        if _TRADE.search(block):
            lines = [x for x in block.split("\n") if x.strip()]
            out += [(x, False) for x in lines if _TRADE.search(x)]
            if len(lines) > 1:
                out.append((" ".join(lines), True))
    return out


def grams(words: list[str]) -> np.ndarray:
    """Hashed uni-, bi- and trigrams, each once."""
    return np.unique([xxhash.xxh32_intdigest(" ".join(words[i : i + n])) % BUCKETS for n in (1, 2, 3) for i in range(len(words) - n + 1)]).astype(np.int64)


@dataclass
class Classifier:
    families: tuple[str, ...]
    weights: np.ndarray
    bias: np.ndarray
    temperature: float = 1.0
    confirm: float = CONFIRM
    #: the chance below which a family is not compared, and how often the comparison misses a family that is there
    least: float = 0.0
    missed: float = 1.0

    def logits(self, words: list[str]) -> np.ndarray:
        g = grams(words)
        return (self.weights[g].sum(0) / max(1.0, len(g) ** 0.5) if len(g) else 0) + self.bias

    def chances(self, words: list[str]) -> np.ndarray:
        z = self.logits(words) / self.temperature
        p = np.exp(z - z.max())
        return p / p.sum()

    def families_of(self, paragraph: str) -> list[tuple[str, float, float]]:
        """(family, calibrated confidence, share of its best template found) of every confirmed family, or of unknown."""
        words = words_of(paragraph)
        p = self.chances(words)
        found: dict[str, tuple[float, float]] = {}
        for family, span in named(paragraph, words).items():
            k = self.families.index(family)
            found[family] = max(float(p[k]), float(self.chances(span)[k])), 1.0
        groups = {_GROUPS[f] for f in (*found, *denied(words))}
        best: dict[str, tuple[float, float, str]] = {}
        for family, group in _GROUPS.items():
            # the classifier chooses among neighbours, the comparison confirms; a paragraph that it calls unknown has none
            chance = float(p[self.families.index(family)])
            if group not in groups and chance >= self.least and (share := template_share(family, words)) >= self.confirm:
                best[group] = max(best.get(group, (0.0, 0.0, "")), (chance, share, family))
        found |= {family: (chance, share) for chance, share, family in best.values()}
        if not found:
            unknown = float(p[self.families.index(UNKNOWN)])
            return [(UNKNOWN, unknown / (unknown + self.missed * (1 - unknown)), 0.0)]  # given that no family was confirmed
        return sorted(((f, c, s) for f, (c, s) in found.items()), key=lambda x: (-x[2], -x[1], x[0]))

    def predict(self, paragraph: str) -> tuple[str, float, float]:
        """The best confirmed family of a paragraph, as in ``families_of``."""
        return self.families_of(paragraph)[0]


def named(paragraph: str, words: list[str]) -> dict[str, list[str]]:
    """The families that a paragraph names, by identifier or by name and version, and the words that do."""
    ids = [x.strip("()\"'.,;") for m in _EXPRESSION.finditer(paragraph) for x in re.split(r"\s+(?:or|and|with)\s+", m[1], flags=re.IGNORECASE)]
    found = {_IDS[x.lower()]: words_of(x) for x in [*ids, *_BARE_ID.findall(paragraph)] if x.lower() in _IDS}
    joined = " ".join(words) + " "
    for family, pattern in _NAMES.items():
        if family not in found and (m := next((m for m in pattern.finditer(joined) if not _DENIED.search(joined[: m.start()])), None)):
            found[family] = m[0].split()
    return found


def denied(words: list[str]) -> set[str]:
    """The families that a paragraph names only to deny them."""
    joined = " ".join(words) + " "
    out = set()
    for family, pattern in _NAMES.items():
        starts = [m.start() for m in pattern.finditer(joined)]
        if starts and all(_DENIED.search(joined[:a]) for a in starts):
            out.add(family)
    return out


_BIGRAMS = {f: [list(zip(w, w[1:], strict=False)) for w in map(words_of, ts)] for f, ts in TEMPLATES.items()}
#: Words that tell a family from its neighbours; a match must have those of its template and no neighbour's.
_VERSIONS = re.compile(r"\d")


def template_share(family: str, words: list[str]) -> float:
    """The largest share of a template's bigrams that the words hold in order; its numbers must all be there."""
    own, there = list(zip(words, words[1:], strict=False)), set(words)
    if not {x for ts in _BIGRAMS[family] for x in ts} & set(own):
        return 0.0
    best = 0.0
    for text, want in zip(TEMPLATES[family], _BIGRAMS[family], strict=True):
        if not {w for w in words_of(text) if _VERSIONS.search(w)} <= there:
            continue
        if _GROUPS[family] in ("gnu", "cc") and any(bool(there & set(x)) != bool(set(words_of(text)) & set(x)) for x in _TELLING):
            continue
        at = found = 0
        for b in want:
            try:
                at = own.index(b, at) + 1
                found += 1
            except ValueError:
                pass
        best = max(best, found / len(want))
    return best


def _variant(text: str, rng: random.Random) -> str:
    words = text.split()
    words = [w for w in words if rng.random() > 0.05 or _VERSIONS.search(w)]
    head = rng.choice(["", "", "", f"Copyright {rng.randint(1990, 2030)} {rng.choice(['the authors', 'A. Person', 'Example Ltd'])}. ", "Note: ", "# ", "// "])
    tail = rng.choice(["", "", ".", ". See the file for details.", "; no warranty."])
    out = head + " ".join(words) + tail
    return out.upper() if rng.random() < 0.1 else out


def train(seed: int = 3, variants: int = VARIANTS, steps: int = 150, ridge: float = 1e-4) -> Classifier:
    """Fit on seeded variants of the templates; one in five variants calibrates the temperature."""
    rng, families = random.Random(seed), (*TEMPLATES, UNKNOWN)
    rows: list[tuple[np.ndarray, int]] = []
    bag = sorted({w for ts in TEMPLATES.values() for t in ts for w in t.split()} | {w for t in OTHERS for w in t.split()})
    for k, f in enumerate(families):
        for _ in range(variants if f != UNKNOWN else variants * 4):
            if f != UNKNOWN:
                text = _variant(rng.choice(TEMPLATES[f]), rng)
            elif (kind := rng.random()) < 0.4:
                text = _variant(rng.choice(OTHERS), rng)
            elif kind < 0.7:  # a piece of a template among other words: less than what confirms a family
                words = rng.choice(TEMPLATES[rng.choice(families[:-1])]).split()
                n = max(1, int(len(words) * rng.uniform(0.15, 0.5)))
                at = rng.randrange(len(words) - n + 1)
                text = " ".join([*rng.choice(OTHERS).split(), *words[at : at + n], *rng.choice(OTHERS).split()])
            else:  # words of the trade in no order
                text = " ".join(rng.choice(bag) for _ in range(rng.randint(3, 20)))
            rows.append((grams(words_of(text)), k, text))
    rng.shuffle(rows)
    held, fit = rows[::5], [r for i, r in enumerate(rows) if i % 5]
    x = np.zeros((len(fit), BUCKETS), np.float32)
    for i, (g, _, _) in enumerate(fit):
        x[i, g] = 1 / max(1.0, len(g) ** 0.5)
    used = np.flatnonzero(x.any(0))
    x, y = x[:, used], np.array([k for _, k, _ in fit])
    w, b = np.zeros((len(used), len(families))), np.zeros(len(families))
    one = np.eye(len(families))[y]
    for step in range(steps):  # full-batch gradient descent with momentum-free decay
        z = x @ w + b
        p = np.exp(z - z.max(1, keepdims=True))
        g = p / p.sum(1, keepdims=True) - one
        rate = 8.0 / (1 + step / 100)
        w -= rate * (x.T @ g / len(fit) * 4 + ridge * w)
        b -= rate * g.mean(0)
    weights = np.zeros((BUCKETS, len(families)))
    weights[used] = w
    c = Classifier(families, weights, b)
    z = np.array([weights[g].sum(0) / max(1.0, len(g) ** 0.5) + b for g, _, _ in held])
    yh = np.array([k for _, k, _ in held])

    def loss(t: float) -> float:
        s = z / t
        s = s - s.max(1, keepdims=True)
        return float((np.log(np.exp(s).sum(1)) - s[np.arange(len(yh)), yh]).mean())

    c.temperature = min((0.25 * 1.1**i for i in range(40)), key=loss)
    # the least chance that a confirmed family of the held-out variants has, and how many of these are not confirmed
    true = [(c.chances(words_of(t))[k], template_share(families[k], words_of(t)) >= c.confirm or families[k] in named(t, words_of(t))) for _, k, t in held if families[k] != UNKNOWN]
    c.least = float(np.quantile([p for p, ok in true if ok], 0.005))
    c.missed = max(1e-3, sum(not ok for _, ok in true) / len(true))
    return c


def scan(docs: DataFrame, classifier: Classifier | None = None) -> DataFrame:
    """doc_id, family, confidence, template_share, paragraph_words, occurrences: a row a document and family found."""
    ship_package(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(classifier or train())

    def run(batches):
        memory: dict[str, list[tuple[str, float, float]]] = {}
        for b in batches:
            rows = []
            for doc_id, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                found: dict[str, list] = {}
                in_lines: set[str] = set()
                for p, whole in paragraphs(text or ""):
                    if p not in memory:
                        if len(memory) > 50_000:
                            memory.clear()
                        memory[p] = shared.value.families_of(p)
                    for family, confidence, share in memory[p]:
                        own = found.setdefault(family, [confidence, share, len(words_of(p)), 0])
                        if (share, confidence) > (own[1], own[0]):
                            own[:3] = confidence, share, len(words_of(p))
                        own[3] += not (whole and family in in_lines)  # a block counts for what its lines don't show
                    in_lines = set() if whole else in_lines | {f for f, _, _ in memory[p]}
                rows += [(doc_id, f, *v) for f, v in sorted(found.items())]
            if rows:
                d, f, c, s, n, k = zip(*rows, strict=True)
                yield batch_of({"doc_id": ("long", d), "family": ("string", f), "confidence": ("double", c), "template_share": ("double", s), "paragraph_words": ("int", n), "occurrences": ("int", k)})

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, "doc_id long, family string, confidence double, template_share double, paragraph_words int, occurrences int")
