"""The patterns of the workloads."""

from __future__ import annotations

from ..plans.pattern_text import parse

V1 = parse("""node p1 where p_type = 'PROMO' and p_size > 25; node p2 where p_brand = 'Brand#7'; node p3 where p_brand = 'Brand#12' and p_size <= 40;
    edge p1 -> p2 within 2; edge p2 -> p3 within 3; edge p3 -> p2 within 4""", "V1")
V2 = parse("""node p4 where p_type = 'LARGE'; node p5 where p_type = 'SMALL'; node p6 where p_type = 'ECONOMY' and p_brand = 'Brand#3'; node p7 where p_type = 'STANDARD';
    edge p4 -> p6 within 3; edge p5 -> p6 within 3; edge p6 -> p7 within 2""", "V2")
V3 = parse("""node q1 where p_type = 'PROMO' and p_size >= 45; node q2 where p_size < 3; node q3 where p_type = 'MEDIUM' and p_size > 2 and p_retailprice > 950;
    node q4 where p_brand = 'Brand#10'; node q5 where p_type = 'LARGE' and p_size < 30; edge q3 -> q2; edge q2 -> q4; edge q4 -> q1; edge q4 -> q5""", "V3")
H1 = parse("""node a where above_55 >= 0; node b where n_purchase >= 17; node c where n_error <= 9; edge a -> b; edge b -> c; edge c -> a within 2""", "H1")
H2 = parse("""node a where above_58 >= 0; node b where n_purchase >= 18; node c where n_error <= 9; edge a -> b within 2; edge b -> c within 2; edge c -> a any""", "H2")
C1 = parse("""node a where c_mktsegment = 'BUILDING' and r_regionkey = 2; node b where c_mktsegment = 'MACHINERY' and c_acctbal > 8000; node c where r_regionkey = 3 and c_acctbal < 0;
    node d where c_mktsegment = 'FURNITURE' and c_acctbal > 9000; edge a -> b; edge a -> c within 2; edge a -> d any; edge d -> a any; edge b -> c within 2; edge b -> d within 2""", "C1")
T1 = parse("""node boss where kind = 'nation'; node client where kind = 'customer' and segment = 'BUILDING'; node part where kind = 'part' and p_type = 'PROMO';
    node supplier where kind = 'supplier' and balance < 6000; edge boss -> client; edge client -> part; edge part -> supplier; edge supplier -> boss; edge client -> supplier within 3""", "T1")
COLOURED = parse("""node client where kind = 'customer' and segment = 'BUILDING'; node part where kind = 'part'; node supplier where kind = 'supplier' and balance < 6000; node place where kind = 'nation';
    edge client -> part within 1 color bought; edge part -> supplier within 1 color supplied_by; edge supplier -> place within 2 color located_in""", "COLOURED")
D1 = parse("""node a where quality = 1; node b where lang = 'en' and n_chars > 500; node c where toxic != 1; edge a -> b; edge b -> c within 2""", "D1")
G1 = parse("""node a where role = 'user' and len > 200; node b where role = 'assistant' and len > 400; node c where role = 'user' and len < 100;
    edge a -> b; edge b -> c within 3; edge a -> c within 2""", "G1")
L1 = parse("""node p where kind = 'page' and lang = 'de'; node h where kind = 'host'; node q where kind = 'page' and lang = 'en'; node t where kind = 'target' and path_length >= 9;
    edge p -> h; edge h -> q; edge q -> t any; edge p -> q within 2""", "L1")
K1 = parse("node a where label = 0; node b where label = 3; node c where label = 7; edge a -> b within 3; edge b -> c within 3; edge c -> a any", "K1")
GEO = parse("""node r0 where region = 0; node r1 where region = 1; node r2 where region = 2; node r3 where region = 3;
    edge r0 -> r1 within 2; edge r0 -> r2 within 3; edge r0 -> r3 any; edge r3 -> r0 any; edge r1 -> r2 within 2; edge r1 -> r3 within 3""", "GEO")
RANGE = parse("""node a where p_type = 'PROMO' and p_size > 40; node b where p_brand = 'Brand#7'; edge a -> b between 2 and 3; edge b -> a within 3""", "RANGE")
PLAIN = parse("node a where p_type = 'PROMO'; node b where p_type = 'LARGE'; node c where p_type = 'SMALL'; edge a -> b; edge b -> c; edge c -> b", "PLAIN")
TRIANGLE = parse("node a where p_type = 'PROMO'; node b where p_type = 'LARGE'; node c where p_type = 'SMALL'; edge a -> b; edge b -> c; edge a -> c", "TRIANGLE")
CHAIN3 = parse("node a where p_type = 'PROMO' and p_size > 25; node b where p_brand = 'Brand#7'; node c where p_type = 'LARGE'; edge a -> b; edge b -> c", "CHAIN3")
ALL_OPS = parse("node a where p_size = 7; node b where p_size != 7 and p_brand = 'Brand#3'; node c where p_size < 3; node d where p_size <= 3; node e where p_retailprice > 1090; node f where p_retailprice >= 1090", "ALL_OPS")


def k_sweep(k: int):
    """The chain of 12 nodes whose 11 edges all have bound k."""
    nodes = "; ".join(f"node n{i} where source = 'src{i}' and n_chars > {400 + 100 * (i % 3)}" for i in range(12))
    return parse(nodes + "; " + "; ".join(f"edge n{i} -> n{i + 1} within {k}" for i in range(11)), f"KS{k}")
