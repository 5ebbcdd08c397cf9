"""The experiment workloads: query shapes over the stored tables."""

from __future__ import annotations

from .query import JoinQuery

#: name -> (atoms, servers)
SHAPES: dict[str, tuple[str, int]] = {
    "chain": ("order_cust(o, c), cust_nation(c, n), nation_region(n, r)", 64),
    "semijoin": ("open_order(o), order_part(o, p), small_part(p)", 64),
    "two_edges_unary": ("order_cust(o, c), cust_nation(c, n), rich_cust(c)", 64),
    "six_cycle_chords": ("hub1(u, v), hub2(v, w), hub3(w, x), hub4(x, y), hub5(y, z), hub6(z, u), hub7(u, w), hub8(x, z)", 64),
    "edge_edge_triangle": ("order_prio(o, pr), order_cust(o, c), cust_supp(c, s), supp_nation(s, n), cust_nation(c, n)", 32),
    "eight_cycle": ("hub1(a, b), hub2(b, c), hub3(c, d), hub4(d, e), hub5(e, f), hub6(f, g), hub7(g, h), hub8(h, a)", 64),
    "path_triangle": ("order_part(o, p), order_cust(o, c), cust_supp(c, s), supp_nation(s, n), cust_nation(c, n)", 32),
    "path_triangle_leaf": ("order_part(o, p), order_cust(o, c), cust_supp(c, s), supp_nation(s, n), cust_nation(c, n), order_prio(o, pr)", 32),
    "two_triangles": ("supp_nation(s, n), cust_nation(c, n), cust_supp(c, s), order_cust(o, c), order_part(o, p), order_supp(o, t), part_supp(p, t)", 32),
    "ternary_pair": ("ternary_a(u, v, w), ternary_b(x, y, z), link_order(u, x), link_part(v, y), link_supp(w, z)", 64),
    "triangle": ("cust_nation(c, n), supp_nation(s, n), cust_supp(c, s)", 64),
    "triangle_heavy": ("order_part(o, p), order_flag(o, f), part_flag(p, f)", 216),
    "triangle_large": ("order_part(o, p), order_supp(o, s), part_supp(p, s)", 64),
    "even_cycle": ("order_cust(o, c), cust_nation(c, n), supp_nation(s, n), order_supp(o, s)", 64),
    "even_cycle_heavy": ("order_cust(o, c), cust_prio(c, pr), status_prio(st, pr), order_status(o, st)", 121),
    "five_cycle": ("hub1(a, b), hub2(b, c), hub3(c, d), hub4(d, e), hub5(e, a)", 32),
    "star3": ("order_cust(o, c), order_prio(o, pr), order_status(o, st)", 64),
    "dense_triangle": ("dense_1(x, y), dense_2(y, z), dense_3(x, z)", 27),
    "matching_triangle": ("matching_1(x, y), matching_2(y, z), matching_3(z, x)", 27),
    "hub_triangle": ("hub1(x, y), hub2(y, z), hub3(z, x)", 27),
    "hub_path_triangle": ("hub1(a, b), hub2(b, c), hub3(c, d), hub4(d, e), hub5(e, c)", 32),
    "hub_two_triangles": ("hub1(a, b), hub2(b, c), hub3(c, a), hub4(c, d), hub5(d, e), hub6(e, f), hub7(f, d)", 32),
    "hub_path_triangle_leaf": ("hub1(a, b), hub2(b, c), hub3(c, d), hub4(d, e), hub5(e, c), hub6(f, b)", 32),
    "event_triangle": ("event_user(e, u), event_type(e, t), user_type(u, t)", 216),
    "four_clique": ("hub1(w, x), hub2(w, y), hub3(w, z), hub4(x, y), hub5(x, z), hub6(y, z)", 16),
    "triangle_two_leaves": ("cust_nation(c, n), supp_nation(s, n), cust_supp(c, s), cust_prio(c, pr), order_cust(o, c)", 32),
    "apart": ("nation_region(n, r), status_prio(st, pr)", 16),
    "guarded": ("line_triple(o, p, s), small_part(p), first_lines(o, p)", 64),
    "doc_triangle": ("doc_source(d, s), doc_lang(d, l), source_lang(s, l)", 64),
    "doc_chain": ("doc_source(d, s), doc2_source(e, s), good_doc(d)", 16),
    "page_chain": ("page_link(a, h), page2_link(b, h)", 16),
    "conversation_triangle": ("conv_role(c, r), conv_token(c, t), role_token(r, t)", 64),
    "contamination": ("benchmark_token(i, t), doc_token(d, t)", 64),
    "vector_triangle": ("vec_label(v, l), vec_bucket(v, b), bucket_label(b, l)", 64),
    "vector_chain": ("vec_label(v, l), vec2_label(w, l)", 16),
}


def workload(name: str) -> tuple[JoinQuery, int]:
    atoms, p = SHAPES[name]
    return JoinQuery.of(name, atoms), p
