"""The catalogue of license notices: name, the words that identify it, wording."""

from __future__ import annotations

from typing import NamedTuple


class Notice(NamedTuple):
    name: str
    keys: tuple[str, ...]  # words that must be among the matched ones; the first, the rarest in ordinary text, is looked for
    text: str


_CC = "This work is licensed under a Creative Commons {} {} International License."
_GNU = "This work is licensed under the GNU {}General Public License, version {}."
_GNU_GRANT = (
    "This {0} is free software: you can redistribute it and/or modify it under the terms of the GNU {1}General Public License as published by the Free Software Foundation, "
    "either version {2} of the License, or (at your option) any later version."
)
_GNU_OLD = (
    "This {0} is free software; you can redistribute it and/or modify it under the terms of the GNU {1}General Public License as published by the Free Software Foundation; "
    "either version {2} of the License, or (at your option) any later version."
)
_CLAUSES = (
    "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: "
    "{}Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. "
    "{}Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution."
)
_WARRANTY = (
    " THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. "
    "IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."
)
_GRANT = (
    "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, "
    "including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so"
)

#: Notices as their publishers word them.
CATALOGUE = (
    Notice("MIT", ("license", "mit"), "Released under the MIT License."),
    Notice("MIT", ("license", "mit"), "This project is licensed under the MIT License."),
    Notice("MIT-grant", ("hereby", "sublicense", "granted"), _GRANT + "."),
    Notice("MIT-text", ("hereby", "sublicense", "noninfringement"), _GRANT + ", subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software." + _WARRANTY),
    Notice("BSD", ("bsd", "license"), "Released under the BSD License."),
    Notice("BSD-2-Clause", ("bsd", "license", "2", "clause"), "Licensed under the BSD 2-Clause License."),
    Notice("BSD-3-Clause", ("bsd", "license", "3", "clause"), "Licensed under the BSD 3-Clause License."),
    Notice("BSD-clauses", ("redistribution", "binary", "permitted"), _CLAUSES.split("{}")[0].strip()),
    Notice("BSD-2-Clause-text", ("redistribution", "retain", "reproduce"), _CLAUSES.format("1. ", "2. ")),
    Notice("BSD-3-Clause-text", ("redistribution", "endorse", "reproduce"), _CLAUSES.format("1. ", "2. ") + " 3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission."),
    Notice("ISC", ("isc", "license"), "Licensed under the ISC License."),
    Notice("ISC-text", ("hereby", "fee", "granted"), "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies."),
    Notice("Apache-2.0", ("apache", "license", "2.0"), "Licensed under the Apache License, Version 2.0."),
    Notice("Apache-2.0-header", ("apache", "compliance", "2.0"), "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at"),
    Notice("MPL-2.0", ("mozilla", "license"), "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at"),
    Notice("EPL-2.0", ("eclipse", "license", "2.0"), "This program and the accompanying materials are made available under the terms of the Eclipse Public License 2.0."),
    Notice("BSL-1.0", ("boost", "license", "1.0"), "Distributed under the Boost Software License, Version 1.0."),
    Notice("Unlicense", ("unencumbered", "public", "domain"), "This is free and unencumbered software released into the public domain."),
    Notice("CC0-1.0", ("cc0", "1.0"), "Licensed under CC0 1.0 Universal."),
    Notice("CC0-1.0", ("commons", "cc0"), "This work is marked with Creative Commons CC0 1.0 Universal Public Domain Dedication."),
    Notice("CC0-dedication", ("waived", "copyright", "rights"), "To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work."),
    *(Notice(f"GPL-{v}.0", ("gnu", "general", v), _GNU.format("", v)) for v in "23"),
    *(Notice(f"LGPL-{v}", ("gnu", "lesser", v), _GNU.format("Lesser ", v)) for v in ("2.1", "3")),
    Notice("AGPL-3.0", ("gnu", "affero", "3"), _GNU.format("Affero ", "3")),
    Notice("GPL-2.0-short", ("gnu", "gpl", "v2"), "This is free software under the GNU GPL v2."),
    Notice("GPL-3.0-short", ("gnu", "gpl", "v3"), "This is free software under the GNU GPL v3."),
    Notice("GPL-3.0-or-later", ("gnu", "general", "3", "later"), _GNU_GRANT.format("program", "", "3")),
    Notice("LGPL-3.0-or-later", ("gnu", "lesser", "3", "later"), _GNU_GRANT.format("library", "Lesser ", "3")),
    Notice("AGPL-3.0-or-later", ("gnu", "affero", "3", "later"), _GNU_GRANT.format("program", "Affero ", "3")),
    Notice("GPL-2.0-or-later", ("gnu", "general", "2", "later"), _GNU_OLD.format("program", "", "2")),
    Notice("LGPL-2.1-or-later", ("gnu", "lesser", "2.1", "later"), _GNU_OLD.format("library", "Lesser ", "2.1")),
    *(Notice(f"CC-{code}-{v}", ("cc", "licensed", *code.lower().split("-"), v), f"Licensed under CC {code} {v}.") for code in ("BY", "BY-SA", "BY-NC", "BY-ND", "BY-NC-SA", "BY-NC-ND") for v in ("3.0", "4.0")),
    *(
        Notice(f"CC-{code}-{v}", ("commons", *words.lower().split("-"), v), _CC.format(words, v))
        for code, words in (("BY", "Attribution"), ("BY-SA", "Attribution-ShareAlike"), ("BY-NC", "Attribution-NonCommercial"), ("BY-ND", "Attribution-NoDerivatives"), ("BY-NC-SA", "Attribution-NonCommercial-ShareAlike"), ("BY-NC-ND", "Attribution-NonCommercial-NoDerivatives"))
        for v in ("3.0", "4.0")
    ),
    *(
        Notice(f"SPDX:{i}", ("spdx", "identifier", *i.lower().split("-")), f"SPDX-License-Identifier: {i}")
        for i in "MIT Apache-2.0 BSD-2-Clause BSD-3-Clause ISC MPL-2.0 EPL-2.0 BSL-1.0 Unlicense CC0-1.0 CC-BY-4.0 CC-BY-SA-4.0 GPL-2.0-only GPL-2.0-or-later GPL-3.0-only GPL-3.0-or-later LGPL-2.1-only LGPL-3.0-only AGPL-3.0-only".split()
    ),
)
