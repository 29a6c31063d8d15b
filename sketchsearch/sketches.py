"""The query set of the commerce workloads: ten small sketches of one to three vertices."""

from __future__ import annotations

#: (query_id, qv, name, type, data). Families: 1, 2 verbatim shapes; 3 a typo; 4 the
#: middle vertex dropped; 5 a link type changed; 6 another vocabulary; 7 missing data;
#: 8 the top of the hierarchy; 9 a supplier; 10 a chain of orders.
VERTICES = [
    (1, 0, "1-URGENT", "Purchase", "F"), (1, 1, "red widget", "SMALL", "widget"), (1, 2, "red widget", "Product", "widget"),
    (2, 0, "blue gear", "LARGE", "gear"), (2, 1, "blue gear", "Product", "gear"),
    (3, 0, "3-MEDIUM", "Purchase", "O"), (3, 1, "cold anvli", "MEDIUM", "anvil"), (3, 2, "cold anvil", "Product", "anvil"),
    (4, 0, "5-LOW", "Purchase", "F"), (4, 1, "old ring", "Product", "ring"),
    (5, 0, "hot bolt", "PROMO", "bolt"), (5, 1, "hot bolt", "Product", "bolt"),
    (6, 0, "zzyzx qqkkq", "SMALL", None), (6, 1, "zzyzx qqkkq", "Product", None),
    (7, 0, "2-HIGH", "Purchase", None), (7, 1, "new plate", "ECONOMY", None),
    (8, 0, "BUILDING", "Account", "ASIA"), (8, 1, "2-HIGH", "Purchase", "O"),
    (9, 0, "large rod", "STANDARD", "rod"), (9, 1, "EUROPE", "Vendor", None),
    (10, 0, "1-URGENT", "Purchase", "O"), (10, 1, "2-HIGH", "Purchase", "O"),
]

#: (query_id, src_qv, dst_qv, etype, is_link)
EDGES = [
    (1, 0, 1, "contains", False), (1, 1, 2, "uses", True),
    (2, 0, 1, "uses", True),
    (3, 0, 1, "contains", False), (3, 1, 2, "uses", True),
    (5, 0, 1, "ships_from", True),
    (6, 0, 1, "uses", True),
    (7, 0, 1, "contains", False),
    (8, 0, 1, "contains", False),
    (9, 0, 1, "ships_from", True),
    (10, 0, 1, "next", True),
]
