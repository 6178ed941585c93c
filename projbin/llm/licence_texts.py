"""Wordings of public licences: full short licences, the notices of long ones, names, web addresses and identifiers."""

from __future__ import annotations

#: Phrases whose every place counts, with their labels.
BASE_PHRASES = [
    ("under the mit license", "mit"),
    ("apache license version 2", "apache-2"),
    ("cc by nc", "cc-by-nc"),
]

#: Clauses that several licences share.
_GRANT = "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so"
_KEPT = "subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software."
_AS_IS = "The software is provided as is, without warranty of any kind, express or implied, including but not limited to the warranties of merchantability, fitness for a particular purpose and noninfringement. In no event shall the authors or copyright holders be liable for any claim, damages or other liability, whether in an action of contract, tort or otherwise, arising from, out of or in connection with the software or the use or other dealings in the software."
_BSD = "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution."
_BSD_3 = "3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission."
_BSD_4 = "3. All advertising materials mentioning features or use of this software must display the following acknowledgement"
_BSD_AS_IS = "This software is provided by the copyright holders and contributors as is and any express or implied warranties, including, but not limited to, the implied warranties of merchantability and fitness for a particular purpose are disclaimed."
_ISC = "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted"
_ISC_KEPT = "provided that the above copyright notice and this permission notice appear in all copies."

_TEXTS = [
    ("mit", _GRANT), ("mit", f"{_GRANT}, {_KEPT} {_AS_IS}"), ("mit", "released under the MIT License"), ("mit", "licensed under the MIT License"), ("mit", "distributed under the terms of the MIT License"),
    ("mit-0", f"{_GRANT}. {_AS_IS}"),
    ("apache-2", "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an as is basis, without warranties or conditions of any kind, either express or implied. See the License for the specific language governing permissions and limitations under the License."),
    ("apache-2", "Licensed under the Apache License, Version 2.0; you may not use this file except in compliance with the License. You may obtain a copy of the License at"),
    ("apache-2", "licensed under the Apache License, Version 2.0"), ("apache-2", "apache.org/licenses/LICENSE-2.0"),
    ("bsd-2", f"{_BSD} {_BSD_AS_IS}"), ("bsd-2", "licensed under the BSD 2-Clause License"),
    ("bsd-3", f"{_BSD} {_BSD_3} {_BSD_AS_IS}"), ("bsd-3", "licensed under the BSD 3-Clause License"), ("bsd-4", f"{_BSD} {_BSD_4}"),
    ("bsd", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met"), ("bsd", "released under the BSD License"), ("bsd", "licensed under the BSD License"),
    ("isc", f"{_ISC}, {_ISC_KEPT}"), ("isc", _ISC), ("0bsd", f"{_ISC}. The software is provided as is and the author disclaims all warranties"), ("isc", "licensed under the ISC License"),
    ("mpl-2", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/."),
    ("mpl-2", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0"), ("mpl-2", "licensed under the Mozilla Public License, version 2.0"),
    ("epl-2", "This program and the accompanying materials are made available under the terms of the Eclipse Public License v2.0 which accompanies this distribution"), ("epl-2", "This program and the accompanying materials are made available under the terms of the Eclipse Public License 2.0 which is available at"),
    ("boost", "Distributed under the Boost Software License, Version 1.0"),
    ("zlib", "This software is provided as-is, without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions"),
    ("unlicense", "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means."),
    ("unlicense", "This is free and unencumbered software released into the public domain"),
    ("wtfpl", "Do what the fuck you want to public license"), ("wtfpl", "released under the WTFPL license"),
    ("cc0", "dedicated to the public domain under CC0 1.0 Universal"), ("cc0", "CC0 1.0 Universal"), ("cc0", "creativecommons.org/publicdomain/zero/1.0"),
    ("all-rights-reserved", "All rights reserved"),
]

#: The GNU licences with the versions in use, and the Creative Commons terms with theirs.
_GNU = [("gpl", "GNU General Public License", ("2", "3")), ("lgpl", "GNU Lesser General Public License", ("2.1", "3")), ("lgpl", "GNU Library General Public License", ("2",)), ("agpl", "GNU Affero General Public License", ("3",))]
_CC = [("by", "Attribution"), ("by-sa", "Attribution-ShareAlike"), ("by-nc", "Attribution-NonCommercial"), ("by-nd", "Attribution-NoDerivatives"), ("by-nc-sa", "Attribution-NonCommercial-ShareAlike"), ("by-nc-nd", "Attribution-NonCommercial-NoDerivatives")]
_CC_VERSIONS = ("2.0", "2.5", "3.0", "4.0")
#: Identifiers of package registries with the labels used here.
_IDENTIFIERS = [
    ("MIT", "mit"), ("Apache-2.0", "apache-2"), ("BSD-2-Clause", "bsd-2"), ("BSD-3-Clause", "bsd-3"), ("ISC", "isc"), ("MPL-2.0", "mpl-2"), ("EPL-2.0", "epl-2"), ("BSL-1.0", "boost"), ("Zlib", "zlib"), ("Unlicense", "unlicense"), ("CC0-1.0", "cc0"), ("0BSD", "0bsd"),
]


def _gnu() -> list[tuple[str, str]]:
    """Notices of the GNU licences: this version only, or any later one; as a program's notice and as a short sentence."""
    out = []
    for short, name, versions in _GNU:
        for v in versions:
            own = f"{short}-{v}"
            for subject in ("This program is free software", "This library is free software"):
                notice = f"{subject}: you can redistribute it and/or modify it under the terms of the {name} as published by the Free Software Foundation"
                out += [(f"{own}-or-later", f"{notice}, either version {v} of the License, or (at your option) any later version"), (own, f"{notice}, version {v} of the License"), (own, f"{notice}, version {v}")]
            out += [(own, f"licensed under the {name}, version {v}"), (own, f"licensed under the terms of the {name} version {v}"), (f"{own}-or-later", f"licensed under the {name}, version {v} or later")]
            full = v if "." in v else f"{v}.0"
            out += [(own, f"SPDX-License-Identifier: {short.upper()}-{full}-only"), (f"{own}-or-later", f"SPDX-License-Identifier: {short.upper()}-{full}-or-later")]
        if len(versions) > 1 or short == "agpl":
            out.append((short, f"licensed under the {name}"))
    return out


def _creative_commons() -> list[tuple[str, str]]:
    out = []
    for short, name in _CC:
        own = f"cc-{short}"
        for v in _CC_VERSIONS:
            out += [(own, f"licensed under a Creative Commons {name} {v} International License"), (own, f"Creative Commons {name} {v}"), (own, f"licensed under CC {short} {v}"), (own, f"CC {short} {v}"), (own, f"creativecommons.org/licenses/{short}/{v}")]
        out.append((own, f"licensed under CC {short}"))
    return out


#: (label, wording) of all templates.
TEMPLATES = _TEXTS + _gnu() + _creative_commons() + [(label, f"SPDX-License-Identifier: {i}") for i, label in _IDENTIFIERS]
