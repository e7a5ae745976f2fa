"""Licence templates. The public wording of licences and of the notices that refer to them."""

#: Label and variant to (text, key phrases that must stand in the file). A label's variants are set apart by a slash.
TEMPLATES = {
    "mit": ("released under the mit license", ("mit license",)),
    "mit/text": (
        """Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated
documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights
to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to
whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission
notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED "AS IS", WITHOUT
WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A
PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES
OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE
SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.""",
        ("permission is hereby granted free of charge", "without warranty of any kind"),
    ),
    "isc": (
        """Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby
granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED
"AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF
MERCHANTABILITY AND FITNESS.""",
        ("with or without fee is hereby granted", "disclaims all warranties"),
    ),
    "bsd": ("redistribution and use in source and binary forms with or without modification are permitted", ("redistribution and use",)),
    "bsd/2-clause": (
        """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the
following conditions are met: Redistributions of source code must retain the above copyright notice, this list of conditions
and the following disclaimer. Redistributions in binary form must reproduce the above copyright notice, this list of
conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.""",
        ("redistribution and use", "redistributions in binary form"),
    ),
    "bsd-3-clause": (
        """may be used to endorse or promote products derived from this software without specific prior written permission""",
        ("endorse or promote products",),
    ),
    "apache-2.0": ("licensed under the apache license version 2 0", ("apache license",)),
    "apache-2.0/notice": (
        """Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with
the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable
law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR
CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and
limitations under the License.""",
        ("apache license", "without warranties or conditions of any kind"),
    ),
    "gpl-3.0": ("this work is licensed under the gnu general public license version 3", ("general public license", "version 3")),
    "gpl-3.0/notice": (
        """This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public
License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.
This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of
MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details.""",
        ("gnu general public license", "version 3 of the license"),
    ),
    "gpl-2.0": ("licensed under the gnu general public license version 2", ("general public license", "version 2")),
    "gpl-2.0/notice": (
        """This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public
License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version.
This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of
MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details.""",
        ("gnu general public license", "version 2 of the license"),
    ),
    "lgpl": ("licensed under the gnu lesser general public license", ("lesser general public license",)),
    "agpl": ("licensed under the gnu affero general public license", ("affero general public license",)),
    "mpl-2.0": (
        """This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not
distributed with this file, You can obtain one at""",
        ("mozilla public license",),
    ),
    "unlicense": (
        """This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use,
compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or
non-commercial, and by any means.""",
        ("released into the public domain",),
    ),
    "cc-by-4.0": ("licensed under cc by 4 0", ("cc by 4 0",)),
    "cc-by-sa": ("licensed under cc by sa", ("cc by sa",)),
    "cc0": ("dedicated to the public domain under cc0", ("cc0",)),
    "copyright": ("copyright all rights reserved", ("copyright", "all rights reserved")),
}
