"""Every tag of a text and expressions of any length."""

import random

from lexdep.llm import license_scans


def test_op6_every_tag_and_long_expressions():
    one_line = b"a.c SPDX-License-Identifier: MIT and then b.c SPDX-License-Identifier: Apache-2.0"
    assert {"mit", "apache-2.0"} <= set(license_scans.scan(one_line)[5].split(","))
    many = [f"x{i}-license" for i in range(300)]
    assert license_scans.scan(f"SPDX-License-Identifier: {' OR '.join(many)}\nand more".encode())[5] == ",".join(sorted(many))
    assert license_scans.longest_expression("a with b with c or d").labels == {"a"}
    assert license_scans.longest_expression("MIT OR (Apache-2.0").labels == {"mit"}
    assert license_scans.longest_expression("( MIT, GPL-2.0 )").labels == {"mit", "gpl-2.0"}


def test_op6_and_or_with_reach_the_output():
    told = lambda e: license_scans.scan(f"SPDX-License-Identifier: {e}".encode())[5:]
    either, both = told("MIT OR GPL-3.0-only"), told("MIT AND GPL-3.0-only")
    assert either[0] == both[0] == "gpl-3.0-only,mit" and either[2:] == (2, 0, "mit") and both[2:] == (1, 2, "gpl-3.0-only,mit")
    assert told("GPL-2.0-only WITH Classpath-exception-2.0")[2:] == (1, 1, "gpl-2.0-only with classpath-exception-2.0")
    assert told("and or with")[2:] == (None, None, None)
    assert told(" AND ".join(f"(MIT OR x{i})" for i in range(100)))[2:4] == (license_scans.MOST_TOLD, 0)
    spread = "SPDX-License-Identifier: MIT\nSPDX-License-Identifier: GPL-2.0-only OR Zlib\nspdx\tlicense  identifier MPL-2.0"
    assert license_scans.scan(spread.encode())[5] == "gpl-2.0-only,mit,mpl-2.0,zlib" and license_scans.scan(spread.encode())[7:] == (2, 1, "mit,mpl-2.0,zlib")


def test_op6_evaluation_against_all_choices():
    rnd = random.Random(6)
    names = ["mit", "gpl-2.0-only", "mpl-2.0", "zlib", "strange-1.0", "lgpl-2.1"]

    def made(depth):
        if depth == 0 or rnd.random() < 0.2:
            name = rnd.choice(names)
            return f"{name} with some-exception" if rnd.random() < 0.2 else name
        inner = f"{made(depth - 1)} {rnd.choice(['and', 'or'])} {made(depth - 1)}"
        return f"( {inner} )" if rnd.random() < 0.5 else inner

    for _ in range(300):
        expression = made(3)
        choices, terms = list(license_scans.choices_of(expression)), license_scans.evaluate(expression)
        assert terms.choices == len(choices)
        assert terms.burden == min(max(map(license_scans.burden_of, c)) for c in choices)
        assert set(terms.lightest) in choices and max(map(license_scans.burden_of, terms.lightest)) == terms.burden
        flat = " or ".join(" and ".join(sorted(c)) for c in choices)
        assert license_scans.evaluate(flat).burden == terms.burden and license_scans.evaluate(flat).choices == len(choices)
