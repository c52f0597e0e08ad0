"""The experiment workloads on the relational graph, with parameters for each scale."""

from __future__ import annotations

import os

PARAMETERS = {
    "sf0.001": {"w1": 400, "w2": (14, 6), "w3b": (390, "L:390:3:1"), "w3c": ("L:390:3:1", "L:400:1:1"), "w4": 1, "w5": (1, 3), "w6": 14, "w7": 19, "w8": 70},
    "sf0.01": {"w1": 400, "w2": (755, 46), "w3b": (390, "L:390:2:1"), "w3c": ("L:390:7:2", "L:400:1:1"), "w4": 1, "w5": (0, 12), "w6": 14, "w7": 257, "w8": 1052},
    "sf0.1": {"w1": 400, "w2": (6984, 184), "w3b": (390, "L:390:2:1"), "w3c": ("L:390:6:1", "L:400:1:1"), "w4": 1, "w5": (588, 12), "w6": 3854, "w7": 7566, "w8": 2493},
}


def parameters(sf_dir: str) -> dict:
    """Those of the scale that a folder is named after, or of sf0.01."""
    return PARAMETERS.get(os.path.basename(sf_dir.rstrip("/")), PARAMETERS["sf0.01"])


def text(name: str, sf_dir: str) -> str:
    """The query text of a workload at a scale."""
    p = parameters(sf_dir)
    report = "(Customer)-[Manages]->(Customer)-[Placed]->({order})-[Contains]->({line})-[ShippedBy]->(Supplier)-[BasedIn]->(Nation)"
    return {
        "w1_short": lambda: f"(Customer)-[Placed]->(#'O:{p['w1']}')-[Contains]->(LineItem)",
        "w2_selective": lambda: f"(#'C:{p['w2'][0]}')-[Placed]->(Order)-[Contains]->(LineItem)-[ShippedBy]->(#'S:{p['w2'][1]}')",
        "w3_report": lambda: report.format(order="Order", line="LineItem"),
        "w3b_two_filters": lambda: report.format(order=f"#'O:{p['w3b'][0]}'", line=f"#'{p['w3b'][1]}'"),
        "w3c_recursive": lambda: f"(Order)-[Contains]->(#'{p['w3c'][0]}')-[ShippedBy]->(Supplier)-[BasedIn]->(Nation)<-[BasedIn]-(Supplier)-[Supplies]->(Part)<-[OfPart]-(#'{p['w3c'][1]}')",
        "w4_closure": lambda: f"(#'C:{p['w4']}'){{ -[Manages]->(Customer) }}*-[Placed]->(Order)",
        "w5_shared": lambda: f"(#'S:{p['w5'][0]}')-[Supplies]->(Part)<-[Supplies]-(#'S:{p['w5'][1]}')",
        "w6_friend_items": lambda: f"(LineItem)<-[Contains]-(Order)<-[Placed]-(Customer)-[Friend]-(#'C:{p['w6']}')",
        "w7_cycle_back": lambda: f"(#'C:{p['w7']}')-[Friend]-(Customer)-[LivesIn]->(Nation)<-[LivesIn]-(#'C:{p['w7']}')",
        "w8_closure_hop": lambda: f"(#'C:1'){{ -[Manages]->(Customer) }}*-[Friend]-(#'C:{p['w8']}')",
        "w10_place": lambda: "(Nation: id = 3)<-[LivesIn]-(Customer)-[Placed]->(Order)",
        "w10_fof": lambda: f"(#'C:{p['w6']}')-[Friend]-(Customer)-[Friend]-(Customer)",
        "w10_descendants": lambda: "(#'C:1'){ -[Manages]->(Customer) }+",
    }[name]()


NAMES = ["w1_short", "w2_selective", "w3_report", "w3b_two_filters", "w3c_recursive", "w4_closure", "w5_shared", "w6_friend_items", "w7_cycle_back", "w8_closure_hop", "w10_place", "w10_fof", "w10_descendants"]
EXPECTED = {
    "w1_short": (9, 4, 3), "w2_selective": (13, 6, 4), "w3_report": (5959, 59951, 599937), "w3b_two_filters": (1, 1, 1), "w3c_recursive": (1, 4, 5),
    "w4_closure": (841, 4685, 54742), "w5_shared": (191, 170, 31), "w6_friend_items": (4048, 483, 388), "w7_cycle_back": (10, 4, 3), "w8_closure_hop": (67, 18, 5),
}
