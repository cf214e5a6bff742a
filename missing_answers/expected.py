"""Refinements that the queries find on the tables of scale 0.01, as (stage, relations, projection, condition, SQL, d).

The SQL of a query judges these: how many unrelated answers each lets in, and whether it is a refinement at all.
"""

EXPECTED: dict[str, list[tuple]] = {
    "relax_unpruned_w1": [
        ('relax', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year >= 1997.0 AND o_totalprice >= 497026.17', 'SELECT DISTINCT c_name FROM customer, orders WHERE o_custkey = c_custkey AND o_year >= 1997.0 AND o_totalprice >= 497026.17', 2.0),
    ],
    "full_w1": [
        ('relax', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year >= 1997.0 AND o_totalprice > 497000', 'SELECT DISTINCT c_name FROM customer, orders WHERE o_custkey = c_custkey AND o_year >= 1997.0 AND o_totalprice > 497000', 1.0),
        ('sharpen', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year >= 1997.0 AND o_totalprice > 497000 AND c_acctbal <= 9307.56', 'SELECT DISTINCT c_name FROM customer, orders WHERE o_custkey = c_custkey AND o_year >= 1997.0 AND o_totalprice > 497000 AND c_acctbal <= 9307.56', 4.0),
    ],
    "tree_w1": [
        ('tree', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_totalprice <= 497257.26 AND c_acctbal <= 9307.56 AND c_acctbal >= -759.85 AND o_month <= 10 AND o_day >= 12 AND o_day <= 30', 'SELECT DISTINCT c_name FROM customer, orders WHERE o_custkey = c_custkey AND o_totalprice <= 497257.26 AND c_acctbal <= 9307.56 AND c_acctbal >= -759.85 AND o_month <= 10 AND o_day >= 12 AND o_day <= 30', 17.0),
    ],
    "relax_unpruned_w6": [
        ('relax', ('supplier', 'nation'), ('s_name',), 's_nationkey = n_nationkey AND s_acctbal >= 3860.91 AND n_regionkey <= 4.0', 'SELECT DISTINCT s_name FROM supplier, nation WHERE s_nationkey = n_nationkey AND s_acctbal >= 3860.91 AND n_regionkey <= 4.0', 2.0),
    ],
    "full_w6": [
        ('relax', ('supplier', 'nation'), ('s_name',), 's_nationkey = n_nationkey AND s_acctbal >= 3860.91 AND n_regionkey <= 4.0', 'SELECT DISTINCT s_name FROM supplier, nation WHERE s_nationkey = n_nationkey AND s_acctbal >= 3860.91 AND n_regionkey <= 4.0', 2.0),
    ],
    "tree_w6": [
        ('tree', ('supplier', 'nation'), ('s_name',), 's_nationkey = n_nationkey AND s_acctbal >= 3860.91 AND s_acctbal <= 9604.14', 'SELECT DISTINCT s_name FROM supplier, nation WHERE s_nationkey = n_nationkey AND s_acctbal >= 3860.91 AND s_acctbal <= 9604.14', 5.0),
    ],
    "relax_unpruned_w7": [
        ('relax', ('customer', 'nation'), ('c_name',), 'c_nationkey = n_nationkey AND c_acctbal >= 9737.4', 'SELECT DISTINCT c_name FROM customer, nation WHERE c_nationkey = n_nationkey AND c_acctbal >= 9737.4', 1.0),
    ],
    "full_w7": [
        ('relax', ('customer', 'nation'), ('c_name',), 'c_nationkey = n_nationkey AND c_acctbal >= 9737.4', 'SELECT DISTINCT c_name FROM customer, nation WHERE c_nationkey = n_nationkey AND c_acctbal >= 9737.4', 1.0),
    ],
    "tree_w7": [
        ('tree', ('customer', 'nation'), ('c_name',), 'c_nationkey = n_nationkey AND c_acctbal >= 9737.4', 'SELECT DISTINCT c_name FROM customer, nation WHERE c_nationkey = n_nationkey AND c_acctbal >= 9737.4', 1.0),
    ],
    "relax_unpruned_w8": [
        ('relax', ('part', 'lineitem'), ('p_name',), 'l_partkey = p_partkey AND p_retailprice >= 998.1 AND l_extendedprice >= 99328.25', 'SELECT DISTINCT p_name FROM part, lineitem WHERE l_partkey = p_partkey AND p_retailprice >= 998.1 AND l_extendedprice >= 99328.25', 2.0),
    ],
    "full_w8": [
        ('relax', ('part', 'lineitem'), ('p_name',), 'l_partkey = p_partkey AND p_retailprice > 998 AND l_extendedprice >= 99328.25', 'SELECT DISTINCT p_name FROM part, lineitem WHERE l_partkey = p_partkey AND p_retailprice > 998 AND l_extendedprice >= 99328.25', 1.0),
    ],
    "tree_w8": [
        ('tree', ('part', 'lineitem'), ('p_name',), 'l_partkey = p_partkey AND p_retailprice >= 998.1 AND p_size <= 47', 'SELECT DISTINCT p_name FROM part, lineitem WHERE l_partkey = p_partkey AND p_retailprice >= 998.1 AND p_size <= 47', 5.0),
    ],
    "explain_w3": [
        ('relax', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year <= 1995.0 AND o_totalprice >= 497887.74', 'SELECT c_name, avg(o_totalprice) AS avg_o_totalprice FROM customer, orders WHERE o_custkey = c_custkey AND o_year <= 1995.0 AND o_totalprice >= 497887.74 GROUP BY c_name', 1.0),
    ],
    "explain_grid_w3": [
        ('relax', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year <= 1995.0 AND o_totalprice >= 497887.74', 'SELECT c_name, avg(o_totalprice) AS avg_o_totalprice FROM customer, orders WHERE o_custkey = c_custkey AND o_year <= 1995.0 AND o_totalprice >= 497887.74 GROUP BY c_name', 1.0),
    ],
    "full_w3": [
        ('relax', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year <= 1995.0 AND o_totalprice >= 497887.74', 'SELECT c_name, avg(o_totalprice) AS avg_o_totalprice FROM customer, orders WHERE o_custkey = c_custkey AND o_year <= 1995.0 AND o_totalprice >= 497887.74 GROUP BY c_name', 1.0),
    ],
    "explain_values_w3": [
        ('relax', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year <= 1995.0 AND o_totalprice >= 497887.74', 'SELECT c_name, avg(o_totalprice) AS avg_o_totalprice FROM customer, orders WHERE o_custkey = c_custkey AND o_year <= 1995.0 AND o_totalprice >= 497887.74 GROUP BY c_name', 1.0),
    ],
    "tree_w3": [
        ('tree', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_totalprice >= 497887.74 AND o_year <= 1995', 'SELECT c_name, avg(o_totalprice) AS avg_o_totalprice FROM customer, orders WHERE o_custkey = c_custkey AND o_totalprice >= 497887.74 AND o_year <= 1995 GROUP BY c_name', 1.0),
    ],
    "explain_w3s": [
        ('relax', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year <= 2000.0 AND o_totalprice >= 478288.58', 'SELECT c_name, sum(o_totalprice) AS sum_o_totalprice FROM customer, orders WHERE o_custkey = c_custkey AND o_year <= 2000.0 AND o_totalprice >= 478288.58 GROUP BY c_name', 2.0),
    ],
    "explain_grid_w3s": [
        ('relax', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year <= 2000.0 AND o_totalprice >= 478288.58', 'SELECT c_name, sum(o_totalprice) AS sum_o_totalprice FROM customer, orders WHERE o_custkey = c_custkey AND o_year <= 2000.0 AND o_totalprice >= 478288.58 GROUP BY c_name', 2.0),
    ],
    "full_w3s": [
        ('relax', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year <= 2000.0 AND o_totalprice >= 478288.58', 'SELECT c_name, sum(o_totalprice) AS sum_o_totalprice FROM customer, orders WHERE o_custkey = c_custkey AND o_year <= 2000.0 AND o_totalprice >= 478288.58 GROUP BY c_name', 2.0),
        ('sharpen', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year <= 2000.0 AND o_totalprice >= 478288.58 AND o_month <= 8', 'SELECT c_name, sum(o_totalprice) AS sum_o_totalprice FROM customer, orders WHERE o_custkey = c_custkey AND o_year <= 2000.0 AND o_totalprice >= 478288.58 AND o_month <= 8 GROUP BY c_name', 5.0),
        ('sharpen', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year <= 2000.0 AND o_totalprice >= 478288.58 AND o_month <= 8 AND o_month >= 3', 'SELECT c_name, sum(o_totalprice) AS sum_o_totalprice FROM customer, orders WHERE o_custkey = c_custkey AND o_year <= 2000.0 AND o_totalprice >= 478288.58 AND o_month <= 8 AND o_month >= 3 GROUP BY c_name', 8.0),
        ('sharpen', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year <= 2000.0 AND o_totalprice >= 478288.58 AND o_month <= 8 AND o_month >= 3 AND c_acctbal >= 419.34', 'SELECT c_name, sum(o_totalprice) AS sum_o_totalprice FROM customer, orders WHERE o_custkey = c_custkey AND o_year <= 2000.0 AND o_totalprice >= 478288.58 AND o_month <= 8 AND o_month >= 3 AND c_acctbal >= 419.34 GROUP BY c_name', 11.0),
        ('sharpen', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year <= 2000.0 AND o_totalprice >= 478288.58 AND o_month <= 8 AND o_month >= 3 AND c_acctbal >= 419.34 AND o_day <= 28', 'SELECT c_name, sum(o_totalprice) AS sum_o_totalprice FROM customer, orders WHERE o_custkey = c_custkey AND o_year <= 2000.0 AND o_totalprice >= 478288.58 AND o_month <= 8 AND o_month >= 3 AND c_acctbal >= 419.34 AND o_day <= 28 GROUP BY c_name', 14.0),
    ],
    "explain_values_w3s": [
        ('relax', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year <= 2000.0 AND o_totalprice >= 478288.58', 'SELECT c_name, sum(o_totalprice) AS sum_o_totalprice FROM customer, orders WHERE o_custkey = c_custkey AND o_year <= 2000.0 AND o_totalprice >= 478288.58 GROUP BY c_name', 2.0),
    ],
    "explain_w4": [
        ('relax', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year >= 1997.0 AND o_totalprice >= 450741.12 AND o_month <= 6', 'SELECT c_name, sum(o_totalprice) AS sum_o_totalprice FROM customer, orders WHERE o_custkey = c_custkey AND o_year >= 1997.0 AND o_totalprice >= 450741.12 AND o_month <= 6 GROUP BY c_name', 2.0),
        ('relax', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year >= 1999.0 AND o_totalprice >= 481046.34 AND o_month <= 9.0', 'SELECT c_name, sum(o_totalprice) AS sum_o_totalprice FROM customer, orders WHERE o_custkey = c_custkey AND o_year >= 1999.0 AND o_totalprice >= 481046.34 AND o_month <= 9.0 GROUP BY c_name', 3.0),
    ],
    "explain_grid_w4": [
        ('relax', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year >= 1997.0 AND o_totalprice >= 450741.12 AND o_month <= 6', 'SELECT c_name, sum(o_totalprice) AS sum_o_totalprice FROM customer, orders WHERE o_custkey = c_custkey AND o_year >= 1997.0 AND o_totalprice >= 450741.12 AND o_month <= 6 GROUP BY c_name', 2.0),
        ('relax', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year >= 1999.0 AND o_totalprice >= 481046.34 AND o_month <= 9.0', 'SELECT c_name, sum(o_totalprice) AS sum_o_totalprice FROM customer, orders WHERE o_custkey = c_custkey AND o_year >= 1999.0 AND o_totalprice >= 481046.34 AND o_month <= 9.0 GROUP BY c_name', 3.0),
    ],
    "full_w4": [
        ('relax', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year >= 1997.0 AND o_totalprice >= 450741.12 AND o_month <= 6', 'SELECT c_name, sum(o_totalprice) AS sum_o_totalprice FROM customer, orders WHERE o_custkey = c_custkey AND o_year >= 1997.0 AND o_totalprice >= 450741.12 AND o_month <= 6 GROUP BY c_name', 2.0),
        ('relax', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year >= 1999.0 AND o_totalprice >= 481046.34 AND o_month <= 9.0', 'SELECT c_name, sum(o_totalprice) AS sum_o_totalprice FROM customer, orders WHERE o_custkey = c_custkey AND o_year >= 1999.0 AND o_totalprice >= 481046.34 AND o_month <= 9.0 GROUP BY c_name', 3.0),
        ('sharpen', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year >= 1999.0 AND o_totalprice >= 481046.34 AND o_month <= 9.0 AND o_day <= 15', 'SELECT c_name, sum(o_totalprice) AS sum_o_totalprice FROM customer, orders WHERE o_custkey = c_custkey AND o_year >= 1999.0 AND o_totalprice >= 481046.34 AND o_month <= 9.0 AND o_day <= 15 GROUP BY c_name', 6.0),
        ('sharpen', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year >= 1999.0 AND o_totalprice >= 481046.34 AND o_month <= 9.0 AND o_day <= 15 AND o_day >= 5', 'SELECT c_name, sum(o_totalprice) AS sum_o_totalprice FROM customer, orders WHERE o_custkey = c_custkey AND o_year >= 1999.0 AND o_totalprice >= 481046.34 AND o_month <= 9.0 AND o_day <= 15 AND o_day >= 5 GROUP BY c_name', 9.0),
        ('sharpen', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year >= 1999.0 AND o_totalprice >= 481046.34 AND o_month <= 9.0 AND o_day <= 15 AND o_day >= 5 AND c_acctbal >= 1405.75', 'SELECT c_name, sum(o_totalprice) AS sum_o_totalprice FROM customer, orders WHERE o_custkey = c_custkey AND o_year >= 1999.0 AND o_totalprice >= 481046.34 AND o_month <= 9.0 AND o_day <= 15 AND o_day >= 5 AND c_acctbal >= 1405.75 GROUP BY c_name', 12.0),
        ('sharpen', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year >= 1999.0 AND o_totalprice >= 481046.34 AND o_month <= 9.0 AND o_day <= 15 AND o_day >= 5 AND c_acctbal >= 1405.75 AND c_acctbal <= 9307.56', 'SELECT c_name, sum(o_totalprice) AS sum_o_totalprice FROM customer, orders WHERE o_custkey = c_custkey AND o_year >= 1999.0 AND o_totalprice >= 481046.34 AND o_month <= 9.0 AND o_day <= 15 AND o_day >= 5 AND c_acctbal >= 1405.75 AND c_acctbal <= 9307.56 GROUP BY c_name', 15.0),
    ],
    "explain_values_w4": [
        ('relax', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year >= 1997.0 AND o_totalprice >= 450741.12 AND o_month <= 6', 'SELECT c_name, sum(o_totalprice) AS sum_o_totalprice FROM customer, orders WHERE o_custkey = c_custkey AND o_year >= 1997.0 AND o_totalprice >= 450741.12 AND o_month <= 6 GROUP BY c_name', 2.0),
        ('relax', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year >= 1999.0 AND o_totalprice >= 481046.34 AND o_month <= 9.0', 'SELECT c_name, sum(o_totalprice) AS sum_o_totalprice FROM customer, orders WHERE o_custkey = c_custkey AND o_year >= 1999.0 AND o_totalprice >= 481046.34 AND o_month <= 9.0 GROUP BY c_name', 3.0),
    ],
    "explain_w5": [
        ('relax', ('customer', 'events'), ('c_name',), 'user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 80', 'SELECT c_name, sum(value) AS sum_value FROM customer, events WHERE user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 80 GROUP BY c_name', 1.0),
        ('relax', ('customer', 'events'), ('c_name',), 'user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 41.0', 'SELECT c_name, sum(value) AS sum_value FROM customer, events WHERE user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 41.0 GROUP BY c_name', 2.0),
        ('relax', ('customer', 'events'), ('c_name',), 'user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 42.0', 'SELECT c_name, sum(value) AS sum_value FROM customer, events WHERE user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 42.0 GROUP BY c_name', 2.0),
        ('relax', ('customer', 'events'), ('c_name',), 'user_id = c_custkey AND value >= 271.38 AND ev_day <= 26.0 AND k <= 41.0', 'SELECT c_name, sum(value) AS sum_value FROM customer, events WHERE user_id = c_custkey AND value >= 271.38 AND ev_day <= 26.0 AND k <= 41.0 GROUP BY c_name', 3.0),
        ('relax', ('customer', 'events'), ('c_name',), 'user_id = c_custkey AND value >= 271.38 AND ev_day <= 26.0 AND k <= 42.0', 'SELECT c_name, sum(value) AS sum_value FROM customer, events WHERE user_id = c_custkey AND value >= 271.38 AND ev_day <= 26.0 AND k <= 42.0 GROUP BY c_name', 3.0),
    ],
    "explain_grid_w5": [
        ('relax', ('customer', 'events'), ('c_name',), 'user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 80', 'SELECT c_name, sum(value) AS sum_value FROM customer, events WHERE user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 80 GROUP BY c_name', 1.0),
        ('relax', ('customer', 'events'), ('c_name',), 'user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 41.0', 'SELECT c_name, sum(value) AS sum_value FROM customer, events WHERE user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 41.0 GROUP BY c_name', 2.0),
        ('relax', ('customer', 'events'), ('c_name',), 'user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 42.0', 'SELECT c_name, sum(value) AS sum_value FROM customer, events WHERE user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 42.0 GROUP BY c_name', 2.0),
        ('relax', ('customer', 'events'), ('c_name',), 'user_id = c_custkey AND value >= 271.38 AND ev_day <= 26.0 AND k <= 41.0', 'SELECT c_name, sum(value) AS sum_value FROM customer, events WHERE user_id = c_custkey AND value >= 271.38 AND ev_day <= 26.0 AND k <= 41.0 GROUP BY c_name', 3.0),
        ('relax', ('customer', 'events'), ('c_name',), 'user_id = c_custkey AND value >= 271.38 AND ev_day <= 26.0 AND k <= 42.0', 'SELECT c_name, sum(value) AS sum_value FROM customer, events WHERE user_id = c_custkey AND value >= 271.38 AND ev_day <= 26.0 AND k <= 42.0 GROUP BY c_name', 3.0),
    ],
    "full_w5": [
        ('relax', ('customer', 'events'), ('c_name',), 'user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 80', 'SELECT c_name, sum(value) AS sum_value FROM customer, events WHERE user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 80 GROUP BY c_name', 1.0),
        ('sharpen', ('customer', 'events'), ('c_name',), 'user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 80 AND c_acctbal <= 2494.0', 'SELECT c_name, sum(value) AS sum_value FROM customer, events WHERE user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 80 AND c_acctbal <= 2494.0 GROUP BY c_name', 4.0),
        ('sharpen', ('customer', 'events'), ('c_name',), 'user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 80 AND c_acctbal <= 2494.0 AND c_acctbal >= 1667.32', 'SELECT c_name, sum(value) AS sum_value FROM customer, events WHERE user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 80 AND c_acctbal <= 2494.0 AND c_acctbal >= 1667.32 GROUP BY c_name', 7.0),
        ('relax', ('customer', 'events'), ('c_name',), 'user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 41.0', 'SELECT c_name, sum(value) AS sum_value FROM customer, events WHERE user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 41.0 GROUP BY c_name', 2.0),
        ('sharpen', ('customer', 'events'), ('c_name',), 'user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 41.0 AND c_acctbal <= 2494.0', 'SELECT c_name, sum(value) AS sum_value FROM customer, events WHERE user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 41.0 AND c_acctbal <= 2494.0 GROUP BY c_name', 5.0),
        ('sharpen', ('customer', 'events'), ('c_name',), 'user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 41.0 AND c_acctbal <= 2494.0 AND c_acctbal >= 1667.32', 'SELECT c_name, sum(value) AS sum_value FROM customer, events WHERE user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 41.0 AND c_acctbal <= 2494.0 AND c_acctbal >= 1667.32 GROUP BY c_name', 8.0),
        ('relax', ('customer', 'events'), ('c_name',), 'user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 42.0', 'SELECT c_name, sum(value) AS sum_value FROM customer, events WHERE user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 42.0 GROUP BY c_name', 2.0),
        ('sharpen', ('customer', 'events'), ('c_name',), 'user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 42.0 AND c_acctbal <= 2494.0', 'SELECT c_name, sum(value) AS sum_value FROM customer, events WHERE user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 42.0 AND c_acctbal <= 2494.0 GROUP BY c_name', 5.0),
        ('sharpen', ('customer', 'events'), ('c_name',), 'user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 42.0 AND c_acctbal <= 2494.0 AND c_acctbal >= 1667.32', 'SELECT c_name, sum(value) AS sum_value FROM customer, events WHERE user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 42.0 AND c_acctbal <= 2494.0 AND c_acctbal >= 1667.32 GROUP BY c_name', 8.0),
        ('relax', ('customer', 'events'), ('c_name',), 'user_id = c_custkey AND value >= 271.38 AND ev_day <= 26.0 AND k <= 41.0', 'SELECT c_name, sum(value) AS sum_value FROM customer, events WHERE user_id = c_custkey AND value >= 271.38 AND ev_day <= 26.0 AND k <= 41.0 GROUP BY c_name', 3.0),
        ('relax', ('customer', 'events'), ('c_name',), 'user_id = c_custkey AND value >= 271.38 AND ev_day <= 26.0 AND k <= 42.0', 'SELECT c_name, sum(value) AS sum_value FROM customer, events WHERE user_id = c_custkey AND value >= 271.38 AND ev_day <= 26.0 AND k <= 42.0 GROUP BY c_name', 3.0),
    ],
    "explain_values_w5": [
        ('relax', ('customer', 'events'), ('c_name',), 'user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 80', 'SELECT c_name, sum(value) AS sum_value FROM customer, events WHERE user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 80 GROUP BY c_name', 1.0),
        ('relax', ('customer', 'events'), ('c_name',), 'user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 41.0', 'SELECT c_name, sum(value) AS sum_value FROM customer, events WHERE user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 41.0 GROUP BY c_name', 2.0),
        ('relax', ('customer', 'events'), ('c_name',), 'user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 42.0', 'SELECT c_name, sum(value) AS sum_value FROM customer, events WHERE user_id = c_custkey AND value >= 271.38 AND ev_day <= 28 AND k <= 42.0 GROUP BY c_name', 2.0),
        ('relax', ('customer', 'events'), ('c_name',), 'user_id = c_custkey AND value >= 271.38 AND ev_day <= 26.0 AND k <= 41.0', 'SELECT c_name, sum(value) AS sum_value FROM customer, events WHERE user_id = c_custkey AND value >= 271.38 AND ev_day <= 26.0 AND k <= 41.0 GROUP BY c_name', 3.0),
        ('relax', ('customer', 'events'), ('c_name',), 'user_id = c_custkey AND value >= 271.38 AND ev_day <= 26.0 AND k <= 42.0', 'SELECT c_name, sum(value) AS sum_value FROM customer, events WHERE user_id = c_custkey AND value >= 271.38 AND ev_day <= 26.0 AND k <= 42.0 GROUP BY c_name', 3.0),
    ],
    "sharpen_adaptive_w1": [
        ('relax', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year >= 1997.0 AND o_totalprice >= 497026.17', 'SELECT DISTINCT c_name FROM customer, orders WHERE o_custkey = c_custkey AND o_year >= 1997.0 AND o_totalprice >= 497026.17', 2.0),
        ('sharpen', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year >= 1997.0 AND o_totalprice >= 497026.17 AND c_acctbal <= 9307.56', 'SELECT DISTINCT c_name FROM customer, orders WHERE o_custkey = c_custkey AND o_year >= 1997.0 AND o_totalprice >= 497026.17 AND c_acctbal <= 9307.56', 5.0),
    ],
    "sharpen_static_w1": [
        ('relax', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year >= 1997.0 AND o_totalprice >= 497026.17', 'SELECT DISTINCT c_name FROM customer, orders WHERE o_custkey = c_custkey AND o_year >= 1997.0 AND o_totalprice >= 497026.17', 2.0),
        ('sharpen', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year >= 1997.0 AND o_totalprice >= 497026.17 AND c_acctbal <= 9307.56', 'SELECT DISTINCT c_name FROM customer, orders WHERE o_custkey = c_custkey AND o_year >= 1997.0 AND o_totalprice >= 497026.17 AND c_acctbal <= 9307.56', 5.0),
    ],
    "sharpen_exact_w1": [
        ('relax', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year >= 1997.0 AND o_totalprice >= 497026.17', 'SELECT DISTINCT c_name FROM customer, orders WHERE o_custkey = c_custkey AND o_year >= 1997.0 AND o_totalprice >= 497026.17', 2.0),
        ('sharpen', ('customer', 'orders'), ('c_name',), 'o_custkey = c_custkey AND o_year >= 1997.0 AND o_totalprice >= 497026.17 AND c_acctbal <= 9307.56', 'SELECT DISTINCT c_name FROM customer, orders WHERE o_custkey = c_custkey AND o_year >= 1997.0 AND o_totalprice >= 497026.17 AND c_acctbal <= 9307.56', 5.0),
    ],
    "schema_drop_w2": [
        ('schema', ('customer', 'nation'), ('c_name', 'n_name'), 'c_nationkey = n_nationkey', 'SELECT DISTINCT c_name, n_name FROM customer, nation WHERE c_nationkey = n_nationkey', 7.0),
        ('sharpen', ('customer', 'nation'), ('c_name', 'n_name'), 'c_nationkey = n_nationkey AND c_acctbal >= 5696.15', 'SELECT DISTINCT c_name, n_name FROM customer, nation WHERE c_nationkey = n_nationkey AND c_acctbal >= 5696.15', 10.0),
        ('sharpen', ('customer', 'nation'), ('c_name', 'n_name'), 'c_nationkey = n_nationkey AND c_acctbal >= 5696.15 AND c_acctbal <= 7806.41', 'SELECT DISTINCT c_name, n_name FROM customer, nation WHERE c_nationkey = n_nationkey AND c_acctbal >= 5696.15 AND c_acctbal <= 7806.41', 13.0),
    ],
    "schema_swap_w2": [
        ('schema', ('customer', 'nation', 'orders'), ('c_name', 'n_name'), 'c_nationkey = n_nationkey AND o_custkey = c_custkey', 'SELECT DISTINCT c_name, n_name FROM customer, nation, orders WHERE c_nationkey = n_nationkey AND o_custkey = c_custkey', 19.0),
        ('sharpen', ('customer', 'nation', 'orders'), ('c_name', 'n_name'), 'c_nationkey = n_nationkey AND o_custkey = c_custkey AND c_acctbal >= 5696.15', 'SELECT DISTINCT c_name, n_name FROM customer, nation, orders WHERE c_nationkey = n_nationkey AND o_custkey = c_custkey AND c_acctbal >= 5696.15', 22.0),
        ('sharpen', ('customer', 'nation', 'orders'), ('c_name', 'n_name'), 'c_nationkey = n_nationkey AND o_custkey = c_custkey AND c_acctbal >= 5696.15 AND c_acctbal <= 7806.41', 'SELECT DISTINCT c_name, n_name FROM customer, nation, orders WHERE c_nationkey = n_nationkey AND o_custkey = c_custkey AND c_acctbal >= 5696.15 AND c_acctbal <= 7806.41', 25.0),
        ('sharpen', ('customer', 'nation', 'orders'), ('c_name', 'n_name'), 'c_nationkey = n_nationkey AND o_custkey = c_custkey AND c_acctbal >= 5696.15 AND c_acctbal <= 7806.41 AND o_day <= 4', 'SELECT DISTINCT c_name, n_name FROM customer, nation, orders WHERE c_nationkey = n_nationkey AND o_custkey = c_custkey AND c_acctbal >= 5696.15 AND c_acctbal <= 7806.41 AND o_day <= 4', 28.0),
        ('sharpen', ('customer', 'nation', 'orders'), ('c_name', 'n_name'), 'c_nationkey = n_nationkey AND o_custkey = c_custkey AND c_acctbal >= 5696.15 AND c_acctbal <= 7806.41 AND o_day <= 4 AND o_month <= 4', 'SELECT DISTINCT c_name, n_name FROM customer, nation, orders WHERE c_nationkey = n_nationkey AND o_custkey = c_custkey AND c_acctbal >= 5696.15 AND c_acctbal <= 7806.41 AND o_day <= 4 AND o_month <= 4', 31.0),
        ('sharpen', ('customer', 'nation', 'orders'), ('c_name', 'n_name'), 'c_nationkey = n_nationkey AND o_custkey = c_custkey AND c_acctbal >= 5696.15 AND c_acctbal <= 7806.41 AND o_day <= 4 AND o_month <= 4 AND o_month >= 2', 'SELECT DISTINCT c_name, n_name FROM customer, nation, orders WHERE c_nationkey = n_nationkey AND o_custkey = c_custkey AND c_acctbal >= 5696.15 AND c_acctbal <= 7806.41 AND o_day <= 4 AND o_month <= 4 AND o_month >= 2', 34.0),
        ('sharpen', ('customer', 'nation', 'orders'), ('c_name', 'n_name'), 'c_nationkey = n_nationkey AND o_custkey = c_custkey AND c_acctbal >= 5696.15 AND c_acctbal <= 7806.41 AND o_day <= 4 AND o_month <= 4 AND o_month >= 2 AND o_day >= 2', 'SELECT DISTINCT c_name, n_name FROM customer, nation, orders WHERE c_nationkey = n_nationkey AND o_custkey = c_custkey AND c_acctbal >= 5696.15 AND c_acctbal <= 7806.41 AND o_day <= 4 AND o_month <= 4 AND o_month >= 2 AND o_day >= 2', 37.0),
    ],
    "schema_w2b": [
        ('sharpen', ('customer', 'lineitem', 'supplier', 'nation'), ('c_name', 's_name'), 'l_suppkey = s_suppkey AND c_nationkey = n_nationkey AND s_nationkey = n_nationkey AND c_nationkey <= 0', 'SELECT DISTINCT c_name, s_name FROM customer, lineitem, supplier, nation WHERE l_suppkey = s_suppkey AND c_nationkey = n_nationkey AND s_nationkey = n_nationkey AND c_nationkey <= 0', 25.0),
        ('sharpen', ('customer', 'lineitem', 'supplier', 'nation'), ('c_name', 's_name'), 'l_suppkey = s_suppkey AND c_nationkey = n_nationkey AND s_nationkey = n_nationkey AND c_nationkey <= 0 AND c_acctbal >= 439.8', 'SELECT DISTINCT c_name, s_name FROM customer, lineitem, supplier, nation WHERE l_suppkey = s_suppkey AND c_nationkey = n_nationkey AND s_nationkey = n_nationkey AND c_nationkey <= 0 AND c_acctbal >= 439.8', 28.0),
    ],
    "schema_w2c": [
        ('relax', ('nation', 'supplier'), ('n_name',), 's_nationkey = n_nationkey AND s_acctbal <= 5014.95', 'SELECT DISTINCT n_name FROM nation, supplier WHERE s_nationkey = n_nationkey AND s_acctbal <= 5014.95', 1.0),
    ],
    "schema_w2d": [
        ('sharpen', ('documents',), ('doc_id',), 'n_chars <= 88', 'SELECT DISTINCT doc_id FROM documents WHERE n_chars <= 88', 8.0),
        ('sharpen', ('documents',), ('doc_id',), 'n_chars <= 88 AND n_chars >= 6', 'SELECT DISTINCT doc_id FROM documents WHERE n_chars <= 88 AND n_chars >= 6', 11.0),
    ],
    "schema_grouped": [
        ('schema', ('customer', 'nation'), ('c_name',), 'c_nationkey = n_nationkey AND c_acctbal >= 7806.41', 'SELECT c_name, max(c_acctbal) AS max_c_acctbal FROM customer, nation WHERE c_nationkey = n_nationkey AND c_acctbal >= 7806.41 GROUP BY c_name', 20.0),
    ],
    "union_w9": [
        ('union', ('supplier',), ('s_name',), 'true', 'SELECT DISTINCT c_name FROM customer WHERE c_acctbal > 9900 UNION SELECT DISTINCT s_name FROM supplier', 7.0),
        ('union', ('supplier',), ('s_name',), 's_acctbal <= 3989.76', 'SELECT DISTINCT c_name FROM customer WHERE c_acctbal > 9900 UNION SELECT DISTINCT s_name FROM supplier WHERE s_acctbal <= 3989.76', 10.0),
        ('union', ('supplier',), ('s_name',), 's_acctbal <= 3989.76 AND s_acctbal >= 3989.76', 'SELECT DISTINCT c_name FROM customer WHERE c_acctbal > 9900 UNION SELECT DISTINCT s_name FROM supplier WHERE s_acctbal <= 3989.76 AND s_acctbal >= 3989.76', 13.0),
    ],
    "relax_variables": [
        ('relax', ('customer', 'orders'), ('c_name', 'o_year'), 'o_custkey = c_custkey AND o_totalprice >= 479962.37', 'SELECT DISTINCT c_name, o_year FROM customer, orders WHERE o_custkey = c_custkey AND o_totalprice >= 479962.37', 1.0),
    ],
    "relax_dont_care": [
        ('relax', ('customer', 'orders'), ('c_name', 'o_year'), 'o_custkey = c_custkey AND o_totalprice >= 498672.52', 'SELECT DISTINCT c_name, o_year FROM customer, orders WHERE o_custkey = c_custkey AND o_totalprice >= 498672.52', 1.0),
    ],
    "explain_sql_text": [
        ('relax', ('supplier', 'nation'), ('s_name',), 's_nationkey = n_nationkey AND s_acctbal >= 3860.91 AND n_regionkey <= 4.0', 'SELECT DISTINCT s_name FROM supplier, nation WHERE s_nationkey = n_nationkey AND s_acctbal >= 3860.91 AND n_regionkey <= 4.0', 2.0),
    ],
}
