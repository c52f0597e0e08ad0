"""Templates of licences and notices in the markup that licenses.py compiles. The public texts, in their order."""

AS_IS = (
    "THE SOFTWARE IS PROVIDED AS IS, WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF "
    "MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE <<var;name=holders;max=8>> BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, "
    "TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE"
)
BSD_CONDITIONS = (
    "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: "
    "<<var;name=bullet;max=1>> Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. "
    "<<var;name=bullet;max=1>> Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. "
)
BSD_ENDORSEMENT = "<<var;name=bullet;max=1>> Neither the name of <<var;name=organisation;max=12>> nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission. "
BSD_DISCLAIMER = (
    "THIS SOFTWARE IS PROVIDED BY <<var;name=holders;max=12>> AS IS AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. "
    "IN NO EVENT SHALL <<var;name=holders;max=12>> BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; "
    "LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, "
    "EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE"
)
GNU_NOTICE = (
    "<<var;name=program;max=6>> is free software: you can redistribute it and/or modify it under the terms of the GNU {name} General Public License as published by the Free Software Foundation, "
    "<<beginOptional>>either<<endOptional>> version {version} of the License<<beginOptional>>, or (at your option) any later version<<endOptional>>"
)

TEMPLATES = {
    # whole licences
    "mit-text": (
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files <<beginOptional>>(the Software)<<endOptional>>, to deal in the Software without restriction, "
        "including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: "
        "The above copyright notice and this permission notice <<beginOptional>>(including the next paragraph)<<endOptional>> shall be included in all copies or substantial portions of the Software. " + AS_IS
    ),
    "isc-text": (
        "Permission to use, copy, modify, and<<beginOptional>>/or<<endOptional>> distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. "
        "THE SOFTWARE IS PROVIDED AS IS AND <<var;name=author;max=8>> DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. "
        "IN NO EVENT SHALL <<var;name=author;max=8>> BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, "
        "NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE"
    ),
    "bsd-2-text": BSD_CONDITIONS + BSD_DISCLAIMER,
    "bsd-3-text": BSD_CONDITIONS + BSD_ENDORSEMENT + BSD_DISCLAIMER,
    "zlib-text": (
        "This software is provided as-is, without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. "
        "Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions: "
        "<<var;name=bullet;max=1>> The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required. "
        "<<var;name=bullet;max=1>> Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software. "
        "<<var;name=bullet;max=1>> This notice may not be removed or altered from any source distribution"
    ),
    "unlicense-text": (
        "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, "
        "for any purpose, commercial or non-commercial, and by any means"
    ),
    # notices
    "apache-2.0-notice": (
        "Licensed under the Apache License, Version 2.0 <<beginOptional>>(the License)<<endOptional>>; you may not use <<var;name=file;max=3>> except in compliance with the License. You may obtain a copy of the License at <<var;name=link;max=8>> "
        "Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an AS IS BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. "
        "See the License for the specific language governing permissions and limitations under the License"
    ),
    "gpl-2.0-notice": GNU_NOTICE.format(name="", version=2),
    "gpl-3.0-notice": GNU_NOTICE.format(name="", version=3),
    "lgpl-2.1-notice": GNU_NOTICE.format(name="Lesser", version="2.1"),
    "lgpl-3.0-notice": GNU_NOTICE.format(name="Lesser", version=3),
    "agpl-3.0-notice": GNU_NOTICE.format(name="Affero", version=3),
    "mpl-2.0-notice": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at <<var;name=link;max=8>>",
    "cc0-notice": "To the extent possible under law, <<var;name=author;max=12>> has waived all copyright and related or neighboring rights to <<var;name=work;max=12>>",
    # mentions in a line
    "mit": "Released under <<beginOptional>>the terms of<<endOptional>> the MIT License",
    "apache-2.0": "Licensed under the Apache License, <<beginOptional>>Version<<endOptional>> 2.0",
    "gpl-3.0": "licensed under the <<beginOptional>>terms of the<<endOptional>> <<beginOptional>>GNU<<endOptional>> General Public License <<beginOptional>>as published by the Free Software Foundation<<endOptional>> <<beginOptional>>either<<endOptional>> version 3",
    "cc-by-4.0": "Licensed under <<beginOptional>>a Creative Commons<<endOptional>> CC BY 4.0",
    "cc-by-nc-4.0": "Licensed under <<beginOptional>>a Creative Commons<<endOptional>> CC BY-NC 4.0",
    "cc-by-sa-4.0": "Licensed under <<beginOptional>>a Creative Commons<<endOptional>> CC BY-SA 4.0",
    "copyright-reserved": "Copyright <<var;name=holder;max=8>> All rights reserved",
}
