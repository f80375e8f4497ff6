"""Query sets on the graph view of the given tables: D mixed operators, L non-selective, B selective."""

from __future__ import annotations

#: name -> (profile, text, types of result columns, DuckDB SQL over the tables)
C, N, S = "'customer/'||c_custkey", "'nation/'||n_nationkey", "'supplier/'||s_suppkey"
P, O = "'part/'||p_partkey", "'order/'||o_orderkey"  # noqa: E741

D: dict[str, tuple[str, str, dict[str, str], str]] = {
    "d01": ("core", 'SELECT ?c {?c :segment "BUILDING"}', {}, f"SELECT {C} AS c FROM customer WHERE c_mktsegment='BUILDING'"),
    "d02": ("core", "ASK {<customer/0> :inNation <nation/2>}", {}, "SELECT count(*)>0 AS ok FROM customer WHERE c_custkey=0 AND c_nationkey=2"),
    "d03": ("core", "SELECT ?p {<customer/0> ?p <nation/2>}", {}, "SELECT 'inNation' AS p FROM customer WHERE c_custkey=0 AND c_nationkey=2"),
    "d04": ("core", "SELECT ?p {<order/0> ?p ?o}", {}, "SELECT unnest(['is_a','placedBy','status','totalPrice','orderDate','priority']) AS p FROM orders WHERE o_orderkey=0"),
    "d05": ("core", "SELECT ?s ?p {?s ?p <nation/2>}", {}, f"SELECT {C} AS s,'inNation' AS p FROM customer WHERE c_nationkey=2 UNION ALL SELECT {S},'inNation' FROM supplier WHERE s_nationkey=2"),
    "d06": ("core", "SELECT ?n ?r {?n :inRegion ?r}", {}, f"SELECT {N} AS n,'region/'||n_regionkey AS r FROM nation"),
    "d07": ("tiny", "SELECT ?s ?p ?o {?s ?p ?o}", {}, f"SELECT 'region/'||r_regionkey AS s,unnest(['is_a','regionName']) AS p,unnest(['Region',r_name]) AS o FROM region UNION ALL SELECT {N},unnest(['is_a','nationName','inRegion']),unnest(['Nation',n_name,'region/'||n_regionkey]) FROM nation"),
    "d08": ("core", 'SELECT ?c {?c :segment "BUILDING"; :inNation <nation/2>}', {}, f"SELECT {C} AS c FROM customer WHERE c_mktsegment='BUILDING' AND c_nationkey=2"),
    "d09": ("core", "SELECT ?p ?z {?p :size ?z FILTER(?z >= 45)}", {"z": "long"}, f"SELECT {P} AS p,CAST(p_size AS BIGINT) AS z FROM part WHERE p_size>=45"),
    "d10": ("core", 'SELECT ?x ?y ?w ?z {?x a <Customer>; :segment "MACHINERY"; :custName ?y; :inNation ?w; :custBalance ?z FILTER(?z >= 9000)}', {"z": "double"}, f"SELECT {C} AS x,c_name AS y,'nation/'||c_nationkey AS w,c_acctbal AS z FROM customer WHERE c_mktsegment='MACHINERY' AND c_acctbal>=9000"),
    "d11": ("core", 'SELECT ?c ?n {?c a <Customer>; :inNation ?n. ?n :inRegion ?r. ?r :regionName "ASIA"}', {}, f"SELECT {C} AS c,{N} AS n FROM customer JOIN nation ON c_nationkey=n_nationkey JOIN region ON n_regionkey=r_regionkey WHERE r_name='ASIA'"),
    "d12": ("core", "SELECT * {{?x :custName ?y} UNION {?z :suppName ?w}}", {}, f"SELECT {C} AS x,c_name AS y,NULL::VARCHAR AS z,NULL::VARCHAR AS w FROM customer UNION ALL SELECT NULL,NULL,{S},s_name FROM supplier"),
    "d13": ("core", "SELECT ?x {{?x a <Customer>; :inNation <nation/3>} UNION {?x a <Supplier>; :inNation <nation/3>}}", {}, f"SELECT {C} AS x FROM customer WHERE c_nationkey=3 UNION ALL SELECT {S} FROM supplier WHERE s_nationkey=3"),
    "d14": ("content", 'SELECT ?d ?q {?d :docLang "de" OPTIONAL {?d :quality ?q}}', {"q": "long"}, "SELECT 'doc/'||d.doc_id AS d,CAST(quality AS BIGINT) AS q FROM documents d LEFT JOIN labels l ON d.doc_id=l.doc_id WHERE lang='de'"),
    "d15": ("content", 'SELECT ?d ?t {?d :docLang "en" OPTIONAL {?d :toxic ?t FILTER(?t = 1)}}', {"t": "long"}, "SELECT 'doc/'||d.doc_id AS d,CAST(toxic AS BIGINT) AS t FROM documents d LEFT JOIN labels l ON d.doc_id=l.doc_id AND toxic=1 WHERE lang='en'"),
    "d16": ("content", "SELECT ?d {?d a <Document> OPTIONAL {?d :quality ?q} FILTER(!bound(?q))}", {}, "SELECT 'doc/'||doc_id AS d FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)"),
    "d17": ("core", 'SELECT ?p ?n {?p :partName ?n FILTER(regex(?n, "^red"))}', {}, f"SELECT {P} AS p,p_name AS n FROM part WHERE p_name LIKE 'red%'"),
    "d18": ("content", 'SELECT ?d {?d :text ?t FILTER(langMatches(lang(?t), "fr"))}', {}, "SELECT 'doc/'||doc_id AS d FROM documents WHERE lang='fr'"),
    "d19": ("core", "SELECT ?o ?v {?o :totalPrice ?v; :placedBy ?c} ORDER BY DESC(?v) ?o LIMIT 10 OFFSET 5", {"v": "double"}, f"SELECT {O} AS o,o_totalprice AS v FROM orders ORDER BY o_totalprice DESC,'order/'||o_orderkey LIMIT 10 OFFSET 5"),
    "d20": ("sales", 'SELECT ?x ?o ?v ?u ?b ?z {?r :regionName "ASIA". ?n :inRegion ?r. {?x a <Customer>; :inNation ?n OPTIONAL {?o :placedBy ?x; :totalPrice ?v FILTER(?v >= 450000)}} UNION {?x a <Supplier>; :inNation ?n OPTIONAL {?l :suppliedBy ?x; :quantity ?u; :ofPart ?p FILTER(?u >= 50) OPTIONAL {?p :brand ?b; :size ?z FILTER(?z >= 45)}}}}', {"v": "double", "u": "double", "z": "long"},
        f"""WITH a AS (SELECT n_nationkey FROM nation JOIN region ON n_regionkey=r_regionkey WHERE r_name='ASIA')
        SELECT {C} AS x,{O} AS o,o_totalprice AS v,NULL::DOUBLE AS u,NULL::VARCHAR AS b,NULL::BIGINT AS z FROM customer JOIN a ON c_nationkey=n_nationkey LEFT JOIN orders ON o_custkey=c_custkey AND o_totalprice>=450000
        UNION ALL SELECT {S},NULL,NULL,l_quantity,p_brand,CAST(p_size AS BIGINT) FROM supplier JOIN a ON s_nationkey=n_nationkey LEFT JOIN lineitem ON l_suppkey=s_suppkey AND l_quantity>=50 LEFT JOIN part ON l_partkey=p_partkey AND p_size>=45"""),
    "d21": ("sales", 'SELECT ?o ?p {?o :placedBy <customer/769>. ?l :ofOrder ?o; :ofPart ?p. ?p :brand "Brand#17"}', {}, f"SELECT {O} AS o,{P} AS p FROM orders JOIN lineitem ON l_orderkey=o_orderkey JOIN part ON l_partkey=p_partkey WHERE o_custkey=769 AND p_brand='Brand#17'"),
    "d22": ("core", 'SELECT ?c ?s ?n {?c :segment "BUILDING"; :inNation ?n; :custBalance ?a. ?s a <Supplier>; :inNation ?n; :suppBalance ?b FILTER(?b > ?a)}', {}, f"SELECT {C} AS c,{S} AS s,'nation/'||c_nationkey AS n FROM customer JOIN supplier ON c_nationkey=s_nationkey WHERE c_mktsegment='BUILDING' AND s_acctbal>c_acctbal"),
    "d23": ("tiny", 'SELECT ?r ?n {?r a <Region>. ?n :nationName "NATION_0"}', {}, f"SELECT 'region/'||r_regionkey AS r,{N} AS n FROM region,nation WHERE n_name='NATION_0'"),
    "d24": ("core", "SELECT ?x ?p {?x ?p ?x}", {}, "SELECT '' AS x,'' AS p WHERE FALSE"),
    "d25": ("stream", 'SELECT ?e ?c ?o {?e :eventType "purchase"; :byUser ?c. ?c :segment "BUILDING" OPTIONAL {?o :placedBy ?c; :priority "1-URGENT"}}', {}, f"SELECT 'event/'||event_id AS e,{C} AS c,{O} AS o FROM events JOIN customer ON user_id=c_custkey LEFT JOIN orders ON o_custkey=c_custkey AND o_orderpriority='1-URGENT' WHERE event_type='purchase' AND c_mktsegment='BUILDING'"),
}

LINE = "lineitem JOIN orders ON l_orderkey=o_orderkey JOIN customer ON o_custkey=c_custkey"
L: dict[str, tuple[str, str, dict[str, str], str]] = {
    "l1": ("sales", "SELECT ?o ?c {?l :ofOrder ?o. ?o :placedBy ?c}", {}, f"SELECT {O} AS o,{C} AS c FROM {LINE}"),
    "l2": ("sales", "SELECT ?o ?p ?s ?q {?l :ofOrder ?o; :ofPart ?p; :suppliedBy ?s; :quantity ?q}", {"q": "double"}, "SELECT 'order/'||l_orderkey AS o,'part/'||l_partkey AS p,'supplier/'||l_suppkey AS s,l_quantity AS q FROM lineitem"),
    "l3": ("sales", "SELECT ?o ?c ?n ?s {?l :ofOrder ?o. ?o :placedBy ?c. ?c :inNation ?n. ?l :suppliedBy ?s. ?s :inNation ?n}", {}, f"SELECT {O} AS o,{C} AS c,'nation/'||c_nationkey AS n,{S} AS s FROM {LINE} JOIN supplier ON l_suppkey=s_suppkey AND s_nationkey=c_nationkey"),
    "l4": ("sales", "SELECT ?o ?c ?n ?r {?l :ofOrder ?o. ?o :placedBy ?c. ?c :inNation ?n. ?n :inRegion ?r}", {}, f"SELECT {O} AS o,{C} AS c,{N} AS n,'region/'||n_regionkey AS r FROM {LINE} JOIN nation ON c_nationkey=n_nationkey"),
    "l5": ("stream", "SELECT ?e ?c ?o {?e :byUser ?c. ?c a <Customer>. ?o :placedBy ?c}", {}, f"SELECT 'event/'||event_id AS e,{C} AS c,{O} AS o FROM events JOIN customer ON user_id=c_custkey JOIN orders ON o_custkey=c_custkey"),
    "l6": ("sales", 'SELECT ?o ?p ?s {?l :ofPart ?p; :suppliedBy ?s; :ofOrder ?o. ?p :partType "PROMO". ?o :priority "1-URGENT"}', {}, f"SELECT {O} AS o,{P} AS p,'supplier/'||l_suppkey AS s FROM lineitem JOIN orders ON l_orderkey=o_orderkey JOIN part ON l_partkey=p_partkey WHERE p_type='PROMO' AND o_orderpriority='1-URGENT'"),
    "l7": ("core", "SELECT ?a ?b {?a :inNation ?b. ?b :inNation ?a}", {}, "SELECT '' AS a,'' AS b WHERE FALSE"),
}

B: dict[str, tuple[str, str, dict[str, str], str]] = {
    "b1": ("core", "SELECT ?c ?y {<order/0> :placedBy ?c. ?c :custName ?y}", {}, f"SELECT {C} AS c,c_name AS y FROM orders JOIN customer ON o_custkey=c_custkey WHERE o_orderkey=0"),
    "b2": ("sales", "SELECT ?o ?q {?o :placedBy <customer/769>. ?l :ofOrder ?o; :quantity ?q}", {"q": "double"}, f"SELECT {O} AS o,l_quantity AS q FROM orders JOIN lineitem ON l_orderkey=o_orderkey WHERE o_custkey=769"),
    "b3": ("sales", 'SELECT ?s ?p {?s a <Supplier>; :inNation <nation/2>. ?l :suppliedBy ?s; :ofPart ?p. ?p :brand "Brand#17"}', {}, f"SELECT {S} AS s,{P} AS p FROM supplier JOIN lineitem ON l_suppkey=s_suppkey JOIN part ON l_partkey=p_partkey WHERE s_nationkey=2 AND p_brand='Brand#17'"),
    "b4": ("sales", 'SELECT ?s ?p {?r :regionName "ASIA". ?n :inRegion ?r. ?s a <Supplier>; :inNation ?n. ?l :suppliedBy ?s; :returnFlag "R"; :ofPart ?p. ?p :brand "Brand#1"; :partType "PROMO"}', {}, f"SELECT {S} AS s,{P} AS p FROM region JOIN nation ON n_regionkey=r_regionkey JOIN supplier ON s_nationkey=n_nationkey JOIN lineitem ON l_suppkey=s_suppkey JOIN part ON l_partkey=p_partkey WHERE r_name='ASIA' AND l_returnflag='R' AND p_brand='Brand#1' AND p_type='PROMO'"),
    "b5": ("stream", 'SELECT ?e ?o {?e :byUser <customer/8>; :eventType "purchase". ?o :placedBy <customer/8>; :priority "1-URGENT"}', {}, f"SELECT 'event/'||event_id AS e,{O} AS o FROM events,orders WHERE user_id=8 AND event_type='purchase' AND o_custkey=8 AND o_orderpriority='1-URGENT'"),
    "b6": ("sales", "SELECT ?o ?q {?l :ofPart <part/5>; :ofOrder ?o. ?m :ofOrder ?o; :ofPart ?q}", {}, "SELECT 'order/'||a.l_orderkey AS o,'part/'||b.l_partkey AS q FROM lineitem a JOIN lineitem b ON a.l_orderkey=b.l_orderkey WHERE a.l_partkey=5"),
    "b7": ("core", "SELECT ?c ?s ?t ?y {<order/0> a <Order>; :placedBy ?c; :status ?s; :totalPrice ?t; :orderDate ?d; :priority ?y}", {"t": "double"}, f"SELECT 'customer/'||o_custkey AS c,o_orderstatus AS s,o_totalprice AS t,o_orderpriority AS y FROM orders WHERE o_orderkey=0"),
    "b8": ("content", 'SELECT ?x ?y {?a :role "system"; :nextTurn ?b. ?b :nextTurn ?c. ?a :inConversation ?x. ?c :turnNo ?y}', {"y": "long"}, "SELECT 'conv/'||a.conv_id AS x,CAST(c.turn AS BIGINT) AS y FROM conversations a JOIN conversations b ON a.conv_id=b.conv_id AND b.turn=a.turn+1 JOIN conversations c ON c.conv_id=b.conv_id AND c.turn=b.turn+1 WHERE a.role='system'"),
}

ALL = D | L | B
