"""Licence notices: the templates that train the classifier and confirm what it finds."""

from __future__ import annotations

#: Paragraphs of the notices of each family, as their publishers word them.
TEMPLATES = {
    "Apache-2.0": (
        "Licensed under the Apache License, Version 2.0.",
        'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0',
        'Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. '
        "See the License for the specific language governing permissions and limitations under the License.",
    ),
    "MIT": (
        "Released under the MIT License.",
        'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation '
        "the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:",
        "The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
    ),
    "ISC": (
        "Licensed under the ISC License.",
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    ),
    "GPL-2.0": (
        "This work is licensed under the GNU General Public License, version 2.",
        "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version.",
    ),
    "GPL-3.0": (
        "This work is licensed under the GNU General Public License, version 3.",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    ),
    "LGPL-2.1": (
        "This library is licensed under the GNU Lesser General Public License, version 2.1.",
        "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation; either version 2.1 of the License, or (at your option) any later version.",
    ),
    "LGPL-3.0": (
        "This library is licensed under the GNU Lesser General Public License, version 3.",
        "This library is free software: you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    ),
    "AGPL-3.0": (
        "This work is licensed under the GNU Affero General Public License, version 3.",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    ),
    "BSD-2-Clause": ("Licensed under the BSD 2-Clause License.", "This file is distributed under the Simplified BSD License, also known as the BSD 2-Clause License."),
    "BSD-3-Clause": (
        "Licensed under the BSD 3-Clause License.",
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met.",
        "Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.",
    ),
    "MPL-2.0": (
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/.",
    ),
    "EPL-2.0": (
        "Licensed under the Eclipse Public License, version 2.0.",
        "This program and the accompanying materials are made available under the terms of the Eclipse Public License 2.0 which is available at https://www.eclipse.org/legal/epl-2.0/",
    ),
    "CC-BY-4.0": ("Licensed under CC BY 4.0.", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
    "CC-BY-SA-4.0": ("Licensed under CC BY-SA 4.0.", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License."),
    "CC-BY-NC-4.0": ("Licensed under CC BY-NC 4.0.", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License."),
    "CC-BY-ND-4.0": ("Licensed under CC BY-ND 4.0.", "This work is licensed under a Creative Commons Attribution-NoDerivatives 4.0 International License."),
    "CC-BY-NC-SA-4.0": ("Licensed under CC BY-NC-SA 4.0.", "This work is licensed under a Creative Commons Attribution-NonCommercial-ShareAlike 4.0 International License."),
    "CC-BY-NC-ND-4.0": ("Licensed under CC BY-NC-ND 4.0.", "This work is licensed under a Creative Commons Attribution-NonCommercial-NoDerivatives 4.0 International License."),
    "CC0-1.0": ("To the extent possible under law, the author has waived all copyright and related rights to this work (CC0 1.0).", "This work is dedicated to the public domain under CC0 1.0 Universal."),
    "Unlicense": (
        "This is free and unencumbered software released into the public domain.",
        "Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
    ),
    "proprietary": ("All rights reserved.", "Copyright by the author. All rights reserved."),
}
#: Phrases of which a passage must hold one to be of a family, and words that it must not hold.
MARKS = {
    "Apache-2.0": (("apache", "governing permissions and limitations"), ()),
    "MIT": (("mit", "deal in the software", "substantial portions of the software"), ()),
    "ISC": (("isc", "with or without fee"), ()),
    "GPL-2.0": (("version 2", "v2", "gpl 2", "2 0"), ("lesser", "library", "affero", "mozilla", "eclipse")),
    "GPL-3.0": (("version 3", "v3", "gpl 3", "3 0"), ("lesser", "library", "affero")),
    "LGPL-2.1": (("2 1", "lgplv2"), ("affero",)),
    "LGPL-3.0": (("version 3", "v3", "lgpl 3", "3 0"), ("affero",)),
    "AGPL-3.0": (("affero", "agpl"), ("lesser",)),
    "BSD-2-Clause": (("2 clause", "simplified"), ("3 clause", "neither the name")),
    "BSD-3-Clause": (("3 clause", "new bsd", "neither the name", "source and binary forms"), ("2 clause", "simplified")),
    "MPL-2.0": (("mozilla", "mpl"), ()),
    "EPL-2.0": (("eclipse", "epl"), ()),
    "CC-BY-4.0": (("cc by", "attribution"), ("sharealike", "sa", "noncommercial", "nc", "noderivatives", "nd")),
    "CC-BY-SA-4.0": (("sharealike", "by sa"), ("noncommercial", "nc", "noderivatives", "nd")),
    "CC-BY-NC-4.0": (("noncommercial", "by nc"), ("sharealike", "sa", "noderivatives", "nd")),
    "CC-BY-ND-4.0": (("noderivatives", "by nd"), ("sharealike", "sa", "noncommercial", "nc")),
    "CC-BY-NC-SA-4.0": (("noncommercial sharealike", "nc sa"), ("noderivatives", "nd")),
    "CC-BY-NC-ND-4.0": (("noncommercial noderivatives", "nc nd"), ("sharealike", "sa")),
    "CC0-1.0": (("cc0", "waived all copyright"), ()),
    "Unlicense": (("unencumbered", "unlicense", "compiled binary"), ()),
    "proprietary": (("all rights reserved",), ()),
}
#: Notices of families that have no class. The first third trains ``unknown``, the
#: second sets the least probability at which a family is named, the last is for tests alone.
OTHERS = (
    "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software (zlib License).",
    "Licensed under the Academic Free License version 3.0.",
    "This file is covered by the Sleepycat License.",
    "This Font Software is licensed under the SIL Open Font License, Version 1.1.",
    "You may use this work under the terms of the Python Software Foundation License, version 2.",
    "Use, modification and distribution are subject to the Ruby License.",
    "Distributed under the Boost Software License, Version 1.0. See accompanying file or copy at the site.",
    "Licensed under the European Union Public Licence, version 1.2.",
    "Released under the Eiffel Forum License, version 2.",
    "This product is licensed under the Common Development and Distribution License.",
    "Distributed under the terms of the Open Software License, revision 3.0.",
    "Use of this file is governed by the Intel Sample Source Code License.",
    "You may use, distribute and copy this work under the Artistic License 2.0.",
    "This file is licensed under the Microsoft Public License.",
    "This work is licensed under the PostgreSQL Licence.",
    "Released under the Universal Permissive License.",
    "This database is made available under the Open Database License, version 1.0.",
    "Use of this source is governed by the Sun Industry Standards Source License.",
)
#: Sentences that name a licence, for the names of families and made-up names.
FRAMES = (
    "Licensed under the {} License, version {}.",
    "This work is licensed under the {} Licence {}.",
    "Released under the {} public license.",
    "Distributed under the terms of the {} agreement, revision {}.",
    "Use of this file is governed by the {} license.",
    "SPDX-License-Identifier: {}-{}.0",
    "This file is licensed under the {} License, Version {}.0.",
    "You may use and copy this work under the {} License {}.0.",
    "The source is made available under the terms of the {} Public License, v. {}.0.",
)


def spdx(family: str) -> str:
    return f"SPDX-License-Identifier: {family}"
