"""License scans by ordered signature rules.

Each rule is a regular expression with a priority and a keyword without which it can't match. A text's keywords are
found in one pass of an Aho-Corasick automaton, and only their rules run. Of overlapping detections, one that lies
within the interval of a detection that ranks higher is suppressed.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import cache

import ahocorasick
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sketchpress.llm.license_sentences import SENTENCES


@dataclass(frozen=True)
class Rule:
    """kind: tag, url, text, grant or notice, in falling priority. keyword: one word in lower case, part of every match."""

    rule_id: str
    license_id: str
    kind: str
    priority: int
    keyword: str
    pattern: str


_PRIORITY = {"tag": 50, "url": 40, "text": 30, "grant": 20, "notice": 10}

#: License id | its names, as an expression | the paths of its address, as an expression (empty: none of its own).
_LICENSES = r"""
0BSD|(?:BSD[ -]Zero[ -]Clause|Zero[ -]Clause BSD|0BSD)|opensource\.org/licen[sc]es?/0bsd
AFL-2.1|Academic Free Licen[sc]e,? (?:version |v\.? ?)?2\.1|opensource\.org/licen[sc]es?/afl-2\.1
AFL-3.0|Academic Free Licen[sc]e(?:,? (?:version |v\.? ?)?3\.0)?|opensource\.org/licen[sc]es?/afl-3\.0
AGPL-1.0|Affero General Public Licen[sc]e,? (?:version |v\.? ?)?1(?:\.0)?|affero\.org/oagpl\.html
AGPL-3.0|(?:GNU )?Affero (?:GNU )?General Public Licen[sc]e(?:,? (?:version |v\.? ?)?3(?:\.0)?)?|gnu\.org/licen[sc]es/agpl(?:-3\.0)?
Apache-1.0|Apache (?:Software )?Licen[sc]e,? (?:version |v\.? ?)?1\.0|apache\.org/licen[sc]es/LICENSE-1\.0
Apache-1.1|Apache (?:Software )?Licen[sc]e,? (?:version |v\.? ?)?1\.1|apache\.org/licen[sc]es/LICENSE-1\.1
Apache-2.0|Apache (?:Software )?Licen[sc]e(?:,? (?:version |v\.? ?)?2(?:\.0)?)?|apache\.org/licen[sc]es/LICENSE-2\.0
APSL-2.0|Apple Public Source Licen[sc]e(?:,? (?:version |v\.? ?)?2\.0)?|opensource\.org/licen[sc]es?/apsl-2\.0
Artistic-1.0|Artistic Licen[sc]e,? (?:version |v\.? ?)?1\.0|opensource\.org/licen[sc]es?/artistic-1\.0
Artistic-2.0|Artistic Licen[sc]e(?:,? (?:version |v\.? ?)?2\.0)?|opensource\.org/licen[sc]es?/artistic-2\.0
BSD-1-Clause|(?:BSD[ -]1[ -]Clause|1[ -]Clause BSD)|opensource\.org/licen[sc]es?/bsd-1-clause
BSD-2-Clause|(?:BSD[ -]2[ -]Clause|2[ -]Clause BSD|Simplified BSD|FreeBSD)|opensource\.org/licen[sc]es?/bsd-2-clause
BSD-3-Clause|(?:BSD[ -]3[ -]Clause|3[ -]Clause BSD|(?:New|Revised|Modified) BSD)|opensource\.org/licen[sc]es?/bsd-3-clause
BSD-4-Clause|(?:BSD[ -]4[ -]Clause|4[ -]Clause BSD|Original BSD)|spdx\.org/licen[sc]es/BSD-4-Clause
BSD-2-Clause-Patent|(?:BSD[ -]2[ -]Clause Plus Patent|BSD\+Patent)|opensource\.org/licen[sc]es?/bsdpluspatent
BSL-1.0|Boost Software Licen[sc]e(?:,? (?:version |v\.? ?)?1\.0)?|boost\.org/LICENSE_1_0
BUSL-1.1|Business Source Licen[sc]e(?:,? (?:version |v\.? ?)?1\.1)?|mariadb\.com/bsl11
CAL-1.0|Cryptographic Autonomy Licen[sc]e(?:,? (?:version |v\.? ?)?1\.0)?|opensource\.org/licen[sc]es?/cal-1\.0
CC-BY-1.0|(?:CC BY 1\.0|Creative Commons Attribution 1\.0)|creativecommons\.org/licenses/by/1\.0
CC-BY-2.0|(?:CC BY 2\.0|Creative Commons Attribution 2\.0)|creativecommons\.org/licenses/by/2\.0
CC-BY-2.5|(?:CC BY 2\.5|Creative Commons Attribution 2\.5)|creativecommons\.org/licenses/by/2\.5
CC-BY-3.0|(?:CC BY 3\.0|Creative Commons Attribution 3\.0)|creativecommons\.org/licenses/by/3\.0
CC-BY-4.0|(?:CC BY 4\.0|Creative Commons Attribution 4\.0)|creativecommons\.org/licenses/by/4\.0
CC-BY-SA-2.0|(?:CC BY-SA 2\.0|Creative Commons Attribution[ -]Share ?Alike 2\.0)|creativecommons\.org/licenses/by-sa/2\.0
CC-BY-SA-2.5|(?:CC BY-SA 2\.5|Creative Commons Attribution[ -]Share ?Alike 2\.5)|creativecommons\.org/licenses/by-sa/2\.5
CC-BY-SA-3.0|(?:CC BY-SA 3\.0|Creative Commons Attribution[ -]Share ?Alike 3\.0)|creativecommons\.org/licenses/by-sa/3\.0
CC-BY-SA-4.0|(?:CC BY-SA 4\.0|Creative Commons Attribution[ -]Share ?Alike 4\.0)|creativecommons\.org/licenses/by-sa/4\.0
CC-BY-NC-2.0|(?:CC BY-NC 2\.0|Creative Commons Attribution[ -]Non-?Commercial 2\.0)|creativecommons\.org/licenses/by-nc/2\.0
CC-BY-NC-3.0|(?:CC BY-NC 3\.0|Creative Commons Attribution[ -]Non-?Commercial 3\.0)|creativecommons\.org/licenses/by-nc/3\.0
CC-BY-NC-4.0|(?:CC BY-NC 4\.0|Creative Commons Attribution[ -]Non-?Commercial 4\.0)|creativecommons\.org/licenses/by-nc/4\.0
CC-BY-ND-3.0|(?:CC BY-ND 3\.0|Creative Commons Attribution[ -]No ?Deriv(?:ative)?s? 3\.0)|creativecommons\.org/licenses/by-nd/3\.0
CC-BY-ND-4.0|(?:CC BY-ND 4\.0|Creative Commons Attribution[ -]No ?Deriv(?:ative)?s? 4\.0)|creativecommons\.org/licenses/by-nd/4\.0
CC-BY-NC-SA-3.0|(?:CC BY-NC-SA 3\.0|Creative Commons Attribution[ -]Non-?Commercial[ -]Share ?Alike 3\.0)|creativecommons\.org/licenses/by-nc-sa/3\.0
CC-BY-NC-SA-4.0|(?:CC BY-NC-SA 4\.0|Creative Commons Attribution[ -]Non-?Commercial[ -]Share ?Alike 4\.0)|creativecommons\.org/licenses/by-nc-sa/4\.0
CC-BY-NC-ND-3.0|(?:CC BY-NC-ND 3\.0|Creative Commons Attribution[ -]Non-?Commercial[ -]No ?Deriv(?:ative)?s? 3\.0)|creativecommons\.org/licenses/by-nc-nd/3\.0
CC-BY-NC-ND-4.0|(?:CC BY-NC-ND 4\.0|Creative Commons Attribution[ -]Non-?Commercial[ -]No ?Deriv(?:ative)?s? 4\.0)|creativecommons\.org/licenses/by-nc-nd/4\.0
CC0-1.0|(?:CC0(?: 1\.0)?|Creative Commons Zero)|creativecommons\.org/publicdomain/zero/1\.0
CDDL-1.0|Common Development and Distribution Licen[sc]e(?:,? (?:version |v\.? ?)?1\.0)?|opensource\.org/licen[sc]es?/cddl-1\.0
CDDL-1.1|Common Development and Distribution Licen[sc]e,? (?:version |v\.? ?)?1\.1|glassfish\.java\.net/public/CDDL\+GPL_1_1
CDLA-Permissive-2.0|Community Data Licen[sc]e Agreement[ ,-]*Permissive(?:,? (?:version |v\.? ?)?2\.0)?|cdla\.dev/permissive-2-0
CDLA-Sharing-1.0|Community Data Licen[sc]e Agreement[ ,-]*Sharing(?:,? (?:version |v\.? ?)?1\.0)?|cdla\.dev/sharing-1-0
CECILL-2.1|CeCILL(?: FREE SOFTWARE)?(?: LICENSE)?(?: AGREEMENT)?,? (?:version |v\.? ?)?2\.1|cecill\.info/licences/Licence_CeCILL_V2\.1
CECILL-B|CeCILL-B|cecill\.info/licences/Licence_CeCILL-B
CECILL-C|CeCILL-C|cecill\.info/licences/Licence_CeCILL-C
CPAL-1.0|Common Public Attribution Licen[sc]e(?:,? (?:version |v\.? ?)?1\.0)?|opensource\.org/licen[sc]es?/cpal-1\.0
CPL-1.0|Common Public Licen[sc]e(?:,? (?:version |v\.? ?)?1\.0)?|opensource\.org/licen[sc]es?/cpl1\.0
ECL-2.0|Educational Community Licen[sc]e(?:,? (?:version |v\.? ?)?2\.0)?|opensource\.org/licen[sc]es?/ecl-2\.0
EFL-2.0|Eiffel Forum Licen[sc]e(?:,? (?:version |v\.? ?)?2)?|opensource\.org/licen[sc]es?/ver2_eiffel
Elastic-2.0|Elastic Licen[sc]e(?:,? (?:version |v\.? ?)?2\.0)?|elastic\.co/licensing/elastic-license
EPL-1.0|Eclipse Public Licen[sc]e,? (?:version |v\.? ?)?1\.0|eclipse\.org/legal/epl-v10
EPL-2.0|Eclipse Public Licen[sc]e(?:,? (?:version |v\.? ?)?2\.0)?|eclipse\.org/legal/epl-(?:v20|2\.0)
EUPL-1.1|European Union Public Licen[sc]e,? (?:version |v\.? ?)?1\.1|joinup\.ec\.europa\.eu/software/page/eupl/licence-eupl
EUPL-1.2|European Union Public Licen[sc]e(?:,? (?:version |v\.? ?)?1\.2)?|joinup\.ec\.europa\.eu/collection/eupl
FTL|FreeType (?:Project )?Licen[sc]e|freetype\.org/license
GFDL-1.2|(?:GNU )?Free Documentation Licen[sc]e,? (?:version |v\.? ?)?1\.2|gnu\.org/licenses/old-licenses/fdl-1\.2
GFDL-1.3|(?:GNU )?Free Documentation Licen[sc]e(?:,? (?:version |v\.? ?)?1\.3)?|gnu\.org/licenses/fdl(?:-1\.3)?
GPL-1.0|GNU General Public Licen[sc]e,? (?:version |v\.? ?)?1(?:\.0)?|gnu\.org/licenses/old-licenses/gpl-1\.0
GPL-2.0|GNU General Public Licen[sc]e,? (?:version |v\.? ?)?2(?:\.0)?|gnu\.org/licenses/old-licenses/gpl-2\.0
GPL-3.0|GNU General Public Licen[sc]e,? (?:version |v\.? ?)?3(?:\.0)?|gnu\.org/licenses/gpl-3\.0
GPL|(?:GNU )?General Public Licen[sc]e|gnu\.org/(?:licenses/gpl|copyleft/gpl)
HPND|Historical Permission Notice and Disclaimer|opensource\.org/licen[sc]es?/hpnd
ICU|(?:ICU|International Components for Unicode) Licen[sc]e|source\.icu-project\.org/repos/icu/trunk/icu4j/main/shared/licenses
IJG|Independent JPEG Group(?:'s)? Licen[sc]e|ijg\.org/files/README-license
IPL-1.0|IBM Public Licen[sc]e(?:,? (?:version |v\.? ?)?1\.0)?|opensource\.org/licen[sc]es?/ibmpl
ISC|(?:ISC|Internet Systems Consortium) Licen[sc]e|opensource\.org/licen[sc]es?/isc
JSON|JSON Licen[sc]e|json\.org/license
LGPL-2.0|GNU (?:Library|Lesser) General Public Licen[sc]e,? (?:version |v\.? ?)?2(?:\.0)?|gnu\.org/licenses/old-licenses/lgpl-2\.0
LGPL-2.1|GNU Lesser General Public Licen[sc]e,? (?:version |v\.? ?)?2\.1|gnu\.org/licenses/old-licenses/lgpl-2\.1
LGPL-3.0|GNU Lesser General Public Licen[sc]e,? (?:version |v\.? ?)?3(?:\.0)?|gnu\.org/licenses/lgpl-3\.0
LGPL|(?:GNU )?(?:Library|Lesser) General Public Licen[sc]e|gnu\.org/(?:licenses/lgpl|copyleft/lesser)
LPPL-1.3c|LaTeX Project Public Licen[sc]e(?:,? (?:version |v\.? ?)?1\.3c?)?|latex-project\.org/lppl
MIT|(?:MIT|Expat|X11) Licen[sc]e|opensource\.org/licen[sc]es?/mit
MIT-0|MIT No Attribution(?: Licen[sc]e)?|github\.com/aws/mit-0
MPL-1.0|Mozilla Public Licen[sc]e,? (?:version |v\.? ?)?1\.0|mozilla\.org/MPL/1\.0
MPL-1.1|Mozilla Public Licen[sc]e,? (?:version |v\.? ?)?1\.1|mozilla\.org/MPL/MPL-1\.1
MPL-2.0|Mozilla Public Licen[sc]e(?:,? (?:version |v\.? ?)?2\.0)?|mozilla\.org/(?:en-US/)?MPL/2\.0
MS-PL|Microsoft Public Licen[sc]e|opensource\.org/licen[sc]es?/ms-pl
MS-RL|Microsoft Reciprocal Licen[sc]e|opensource\.org/licen[sc]es?/ms-rl
MulanPSL-2.0|Mulan (?:PSL|Permissive Software Licen[sc]e),? ?(?:version |v\.? ?)?2|license\.coscl\.org\.cn/MulanPSL2
NCSA|(?:University of Illinois/?(?:NCSA)? Open Source|NCSA(?: Open Source)?) Licen[sc]e|opensource\.org/licen[sc]es?/ncsa
NPL-1.1|Netscape Public Licen[sc]e(?:,? (?:version |v\.? ?)?1\.1)?|mozilla\.org/NPL
ODbL-1.0|(?:Open Database Licen[sc]e|ODbL)|opendatacommons\.org/licenses/odbl
ODC-By-1.0|(?:Open Data Commons Attribution Licen[sc]e|ODC-By)|opendatacommons\.org/licenses/by
PDDL-1.0|(?:Public Domain Dedication and Licen[sc]e|PDDL)|opendatacommons\.org/licenses/pddl
OFL-1.1|(?:SIL )?Open Font Licen[sc]e(?:,? (?:version |v\.? ?)?1\.1)?|scripts\.sil\.org/OFL
OGL-UK-3.0|Open Government Licen[sc]e(?:,? ?(?:version |v\.? ?)?3\.0)?|nationalarchives\.gov\.uk/doc/open-government-licence/version/3
OLDAP-2.8|OpenLDAP Public Licen[sc]e(?:,? (?:version |v\.? ?)?2\.8)?|openldap\.org/software/release/license
OpenSSL|OpenSSL Licen[sc]e|openssl\.org/source/license
OSL-2.1|Open Software Licen[sc]e,? (?:version |v\.? ?)?2\.1|opensource\.org/licen[sc]es?/osl-2\.1
OSL-3.0|Open Software Licen[sc]e(?:,? (?:version |v\.? ?)?3\.0)?|opensource\.org/licen[sc]es?/osl-3\.0
PHP-3.01|PHP Licen[sc]e(?:,? (?:version |v\.? ?)?3\.01)?|php\.net/license/3_01
PostgreSQL|PostgreSQL Licen[sc]e|postgresql\.org/about/licence
PSF-2.0|(?:Python Software Foundation|PSF) Licen[sc]e(?: Agreement)?|python\.org/psf/license
QPL-1.0|Q Public Licen[sc]e(?:,? (?:version |v\.? ?)?1\.0)?|opensource\.org/licen[sc]es?/qpl-1\.0
Ruby|Ruby Licen[sc]e|ruby-lang\.org/en/about/license
RPL-1.5|Reciprocal Public Licen[sc]e(?:,? (?:version |v\.? ?)?1\.5)?|opensource\.org/licen[sc]es?/rpl-1\.5
Sleepycat|Sleepycat (?:Public )?Licen[sc]e|opensource\.org/licen[sc]es?/sleepycat
SPL-1.0|Sun Public Licen[sc]e(?:,? (?:version |v\.? ?)?1\.0)?|opensource\.org/licen[sc]es?/sunpublic
SSPL-1.0|Server Side Public Licen[sc]e(?:,? (?:version |v\.? ?)?1)?|mongodb\.com/licensing/server-side-public-license
Unicode-DFS-2016|Unicode(?:, Inc\.)? Licen[sc]e(?: Agreement)?|unicode\.org/(?:copyright|license)
Unlicense|Unlicense|unlicense\.org
UPL-1.0|Universal Permissive Licen[sc]e(?:,? (?:version |v\.? ?)?1\.0)?|oss\.oracle\.com/licenses/upl
Vim|Vim Licen[sc]e|vimhelp\.org/uganda\.txt\.html#license
W3C|W3C Software (?:Notice and )?Licen[sc]e|w3\.org/Consortium/Legal/2002/copyright-software
WTFPL|(?:Do What The Fuck You Want To Public Licen[sc]e|WTFPL)|wtfpl\.net
X11|X11 Licen[sc]e Distribution Modification Variant|spdx\.org/licen[sc]es/X11-distribute-modifications-variant
Zlib|(?:zlib(?:/libpng)?) Licen[sc]e|zlib\.net/zlib_license
ZPL-2.1|Zope Public Licen[sc]e(?:,? (?:version |v\.? ?)?2\.1)?|opensource\.org/licen[sc]es?/zpl-2\.1
"""

def _columns(line: str) -> list[str]:
    """The parts of a line between bars outside of brackets."""
    parts, depth = [""], 0
    for c in line:
        depth += (c == "(") - (c == ")")
        if c == "|" and not depth:
            parts.append("")
        else:
            parts[-1] += c
    return parts


def _keyword_of(pattern: str) -> str:
    """A plain stretch without blanks that every match holds, in lower case: "licen", or else the longest."""
    plain = regex.sub(r"\((?:[^()]|\([^()]*\))*\)[?*]?|\[[^\]]*\][?*]?|\\?.\?|\.[*+]|\s", "\x00", pattern).replace("\\", "")
    stretches = plain.lower().split("\x00")
    return "licen" if any("licen" in x for x in stretches) else max(stretches, key=len)


def _alternatives(names: str) -> list[str]:
    """The names of an expression that is one group of them, or the expression itself."""
    inner = regex.fullmatch(r"\(\?:((?:[^()]|\((?:[^()]|\([^()]*\))*\))*)\)", names)
    return _columns(inner[1]) if inner else [names]


@cache
def rules() -> tuple[Rule, ...]:
    """All rules, in the order in which they rank: by priority, then as written."""
    found: list[Rule] = []

    def add(license_id: str, kind: str, keyword: str, pattern: str) -> None:
        found.append(Rule(f"{license_id}/{kind}-{sum(r.license_id == license_id for r in found)}", license_id, kind, _PRIORITY[kind], keyword, pattern))

    for line in _LICENSES.strip().splitlines():
        license_id, names, path = _columns(line)
        add(license_id, "tag", "spdx-license-identifier", rf"SPDX-License-Identifier:[ \t]*\(?{regex.escape(license_id)}(?:-only|-or-later|\+)?(?![\w.+-]*\w)")
        add(license_id, "url", _keyword_of(path), rf"(?:https?://)?(?:www\.)?{path}(?:[/.][\w./-]*\w)?")
        for name in _alternatives(names):
            keyword = _keyword_of(name)
            add(license_id, "grant", keyword, rf"(?:(?:dual[- ])?licen[sc]ed|released|distributed|made available|available|provided|published) (?:to you )?under (?:the )?(?:terms of )?(?:the )?{name}(?: licen[sc]e)?(?![.\d]*\d)")
            add(license_id, "notice", keyword, rf"(?<!\w){name}(?: licen[sc]e)?(?!\w|[.\d]*\d)")
    for line in SENTENCES.strip().splitlines():
        add(*line.split("|", 3))
    return tuple(sorted(found, key=lambda r: -r.priority))


#: Any run of blanks and comment marks; the marks of some languages count where a line begins with them.
_BLANK = r"(?:(?:[\r\n][ \t]*+(?:--+|[%!>|]+|dnl\b|REM\b)|[\s#*/;])++)"


def _compiled(rule: Rule) -> regex.Pattern:
    """The expression, without case. A blank in a sentence or name matches any blanks, line ends and comment marks."""
    if rule.kind in ("tag", "url"):
        return regex.compile(rule.pattern, regex.IGNORECASE)
    parts = regex.split(r"(\[[^\]]*\])", rule.pattern)
    parts[::2] = [p.replace(" ", _BLANK) for p in parts[::2]]
    parts[1::2] = [p.replace(" ", r"\s") for p in parts[1::2]]
    return regex.compile("".join(parts), regex.IGNORECASE)


class Scanner:
    """The compiled rules and the automaton of their keywords."""

    def __init__(self) -> None:
        self.patterns = [(r, _compiled(r)) for r in rules()]
        by_keyword: dict[str, list[int]] = {}
        for n, r in enumerate(rules()):
            by_keyword.setdefault(r.keyword, []).append(n)
        self.automaton = ahocorasick.Automaton()
        for keyword, numbers in by_keyword.items():
            self.automaton.add_word(keyword, numbers)
        self.automaton.make_automaton()

    def scan(self, text: str, gated: bool = True) -> list[tuple[int, int, int]]:
        """(start, end, rank of the rule) of what stays, by place. gated=False runs every rule: same result, slower."""
        ranks = range(len(self.patterns))
        if gated:
            ranks = sorted({n for _, numbers in self.automaton.iter(_ascii_lower(text)) for n in numbers})
        found = [(m.start(), m.end(), n) for n in ranks for m in self.patterns[n][1].finditer(text)]
        return suppressed(found)


def _ascii_lower(text: str) -> str:
    return text if text.islower() else text.translate(_FOLD)


#: Rules ignore case, and two letters beyond ASCII fold to ASCII ones: long s and the Kelvin sign.
_FOLD = {**{i: i + 32 for i in range(65, 91)}, 0x17F: ord("s"), 0x212A: ord("k")}


def suppressed(found: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    """Detections less those within the interval of a higher one; of one interval's equals the first rule stays.

    Detections rank by length where one holds the other strictly within one priority, and by priority otherwise:
    a detection goes if another of at least its priority holds it (at equal intervals: one of an earlier rule).
    """
    priority = [r.priority for r in rules()]
    kept: list[tuple[int, int, int]] = []
    reach: dict[int, int] = {}  # priority -> furthest end of the detections so far that start no later
    for start, end, n in sorted(set(found), key=lambda x: (x[0], -x[1], x[2])):
        if not any(p >= priority[n] and e >= end for p, e in reach.items()):
            kept.append((start, end, n))
        reach[priority[n]] = max(reach.get(priority[n], -1), end)
    return kept


def detections(docs: DataFrame) -> DataFrame:
    """(doc_id, license_id, rule_id, kind, start, end, matched): a row for each detection that stays.

    Places count characters of the text, from 0, end exclusive. Texts that are null, empty or without a license give
    no rows; a null doc_id is kept as such; repeated rows give their detections repeatedly. Texts of any length are
    scanned whole.
    """
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scanner = Scanner()
        for batch in batches:
            out: list[tuple] = []
            for doc_id, text in zip(batch.column(0), batch.column(1)):
                words = text.as_py()
                for start, end, n in scanner.scan(words):
                    r = scanner.patterns[n][0]
                    out.append((doc_id.as_py(), r.license_id, r.rule_id, r.kind, start, end, words[start:end]))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), _TYPES)], names=_NAMES)

    return docs.where("text <> ''").select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, license_id string, rule_id string, kind string, start int, end int, matched string")


_NAMES = ["doc_id", "license_id", "rule_id", "kind", "start", "end", "matched"]
_TYPES = [pa.int64(), *[pa.string()] * 3, pa.int32(), pa.int32(), pa.string()]
