"""Runs measured by experiments.py at sf0.01; the summaries of speedups, rates, scaling and trend are read off them.

Columns of RUNS: workload, graph, kernel, variant, k, threads, rounds, edges, swept, millis.
"""

MEASURED = [
    ('methods', 'page_nav', 'row_credit', 'auto', 8, 8, 2, 416, 444, 3596.1),
    ('methods', 'page_nav', 'row_credit', 'arrays', 8, 8, 2, 416, 444, 4099.2),
    ('methods', 'page_nav', 'row_credit', 'frontier', 8, 8, 2, 416, 444, 4307.6),
    ('methods', 'page_nav', 'masked', 'jacobi', 8, 8, 2, 416, 444, 2832.6),
    ('methods', 'page_nav', 'incidence', 'jacobi', 8, 8, 2, 416, 444, 3257.4),
    ('methods', 'page_nav', 'framework', 'jacobi', 8, 8, 2, 416, 444, 2283.8),
    ('methods', 'page_nav', 'framework', 'in_place', 8, 8, 4, 416, 444, 6404.9),
    ('methods', 'page_nav', 'serial', 'one task', 8, 8, 2, 416, 444, 3365.0),
    ('methods', 'doc_sent', 'row_credit', 'auto', 65, 8, 2, 2490, 4570, 2717.3),
    ('methods', 'doc_sent', 'row_credit', 'arrays', 65, 8, 2, 2490, 4570, 3495.8),
    ('methods', 'doc_sent', 'row_credit', 'frontier', 65, 8, 2, 2490, 4570, 3662.9),
    ('methods', 'doc_sent', 'masked', 'jacobi', 65, 8, 2, 2490, 4570, 2459.5),
    ('methods', 'doc_sent', 'incidence', 'jacobi', 65, 8, 2, 2490, 4570, 3595.8),
    ('methods', 'doc_sent', 'framework', 'jacobi', 65, 8, 2, 2490, 4570, 2165.6),
    ('methods', 'doc_sent', 'framework', 'in_place', 65, 8, 4, 2490, 4570, 6306.8),
    ('methods', 'doc_sent', 'serial', 'one task', 65, 8, 2, 2490, 4570, 3840.3),
    ('methods', 'embed_cos', 'row_credit', 'auto', 3, 8, 2, 990, 1183, 2515.0),
    ('methods', 'embed_cos', 'row_credit', 'arrays', 3, 8, 2, 990, 1183, 3199.3),
    ('methods', 'embed_cos', 'row_credit', 'frontier', 3, 8, 2, 990, 1183, 3190.9),
    ('methods', 'embed_cos', 'masked', 'jacobi', 3, 8, 2, 990, 1183, 2238.3),
    ('methods', 'embed_cos', 'incidence', 'jacobi', 3, 8, 2, 990, 1183, 2468.7),
    ('methods', 'embed_cos', 'framework', 'jacobi', 3, 8, 2, 990, 1183, 1750.1),
    ('methods', 'embed_cos', 'framework', 'in_place', 3, 8, 4, 990, 1183, 5553.8),
    ('methods', 'embed_cos', 'serial', 'one task', 3, 8, 2, 990, 1183, 3106.9),
    ('methods', 'cosupp', 'row_credit', 'auto', 5, 8, 5, 455, 582, 4892.1),
    ('methods', 'cosupp', 'row_credit', 'arrays', 5, 8, 5, 455, 582, 6319.5),
    ('methods', 'cosupp', 'row_credit', 'frontier', 5, 8, 5, 455, 582, 6943.9),
    ('methods', 'cosupp', 'masked', 'jacobi', 5, 8, 5, 455, 582, 4666.2),
    ('methods', 'cosupp', 'incidence', 'jacobi', 5, 8, 5, 455, 582, 5211.8),
    ('methods', 'cosupp', 'framework', 'jacobi', 5, 8, 5, 455, 582, 3854.5),
    ('methods', 'cosupp', 'framework', 'in_place', 5, 8, 8, 455, 543, 10322.1),
    ('methods', 'cosupp', 'serial', 'one task', 5, 8, 5, 455, 582, 5207.4),
    ('methods', 'page_nav1', 'row_credit', 'auto', 29, 8, 2, 1321, 1727, 2410.1),
    ('methods', 'page_nav1', 'row_credit', 'arrays', 29, 8, 2, 1321, 1727, 2913.1),
    ('methods', 'page_nav1', 'row_credit', 'frontier', 29, 8, 2, 1321, 1727, 3172.5),
    ('methods', 'page_nav1', 'masked', 'jacobi', 29, 8, 2, 1321, 1727, 2058.6),
    ('methods', 'page_nav1', 'incidence', 'jacobi', 29, 8, 2, 1321, 1727, 2639.4),
    ('methods', 'page_nav1', 'framework', 'jacobi', 29, 8, 2, 1321, 1727, 1666.9),
    ('methods', 'page_nav1', 'framework', 'in_place', 29, 8, 4, 1321, 1727, 4969.1),
    ('methods', 'page_nav1', 'serial', 'one task', 29, 8, 2, 1321, 1727, 2956.6),
    ('methods', 'fk_star', 'row_credit', 'auto', 2, 8, 1, 1600, 1600, 1417.2),
    ('methods', 'fk_star', 'row_credit', 'arrays', 2, 8, 1, 1600, 1600, 1494.3),
    ('methods', 'fk_star', 'row_credit', 'frontier', 2, 8, 1, 1600, 1600, 1822.2),
    ('methods', 'fk_star', 'masked', 'jacobi', 2, 8, 1, 1600, 1600, 1149.8),
    ('methods', 'fk_star', 'incidence', 'jacobi', 2, 8, 1, 1600, 1600, 1473.3),
    ('methods', 'fk_star', 'framework', 'jacobi', 2, 8, 1, 1600, 1600, 1096.7),
    ('methods', 'fk_star', 'framework', 'in_place', 2, 8, 2, 1600, 1600, 2692.0),
    ('methods', 'fk_star', 'serial', 'one task', 2, 8, 1, 1600, 1600, 1907.5),
    ('methods', 'copart', 'row_credit', 'auto', 13, 8, 5, 115729, 182903, 11000.8),
    ('methods', 'copart', 'row_credit', 'arrays', 13, 8, 5, 115729, 182903, 11781.4),
    ('methods', 'copart', 'row_credit', 'frontier', 13, 8, 5, 115729, 182903, 17681.1),
    ('methods', 'copart', 'masked', 'jacobi', 13, 8, 5, 115729, 182903, 13362.4),
    ('threads', 'page_nav', 'row_credit', 'auto', 8, 1, 2, 416, 444, 3671.8),
    ('threads', 'copart', 'row_credit', 'auto', 13, 1, 5, 115729, 182903, 10711.3),
    ('threads', 'page_nav', 'row_credit', 'auto', 8, 2, 2, 416, 444, 3810.9),
    ('threads', 'copart', 'row_credit', 'auto', 13, 2, 5, 115729, 182903, 11273.5),
    ('threads', 'page_nav', 'row_credit', 'auto', 8, 4, 2, 416, 444, 4006.8),
    ('threads', 'copart', 'row_credit', 'auto', 13, 4, 5, 115729, 182903, 9893.3),
    ('threads', 'page_nav', 'row_credit', 'auto', 8, 8, 2, 416, 444, 4076.8),
    ('threads', 'copart', 'row_credit', 'auto', 13, 8, 5, 115729, 182903, 10007.3),
    ('ablations', 'page_nav1', 'row_credit', 'fused', 29, 8, 2, 1321, 1727, 5266.3),
    ('ablations', 'page_nav1', 'row_credit', 'unfused', 29, 8, 2, 1321, 1727, 4587.9),
    ('ablations', 'page_nav1', 'row_credit', 'unpacked', 29, 8, 2, 1321, 2642, 4144.9),
    ('ablations', 'page_nav1', 'row_credit', 'core first', 29, 8, 1, 1321, 406, 3975.7),
    ('ablations', 'page_nav1', 'row_credit_support', 'late end', 29, 8, 0, 1321, 1321, 1114.6),
    ('ablations', 'page_nav1', 'row_credit_support', 'early end', 29, 8, 0, 1321, 1321, 1098.1),
    ('ablations', 'copart', 'row_credit', 'fused', 13, 8, 5, 115729, 182903, 12495.0),
    ('ablations', 'copart', 'row_credit', 'unfused', 13, 8, 5, 115729, 182903, 14213.9),
    ('ablations', 'copart', 'row_credit', 'unpacked', 13, 8, 5, 115729, 578645, 12365.4),
    ('ablations', 'copart', 'row_credit', 'core first', 13, 8, 5, 115729, 182903, 9821.9),
    ('ablations', 'copart', 'row_credit_support', 'late end', 13, 8, 0, 115729, 115729, 3362.6),
    ('ablations', 'copart', 'row_credit_support', 'early end', 13, 8, 0, 115729, 115729, 3083.8),
]
