"""SQL for the queries of this package that SQL can express, from their definitions alone."""

from __future__ import annotations

#: All windows of an item's size around shingles that meet, compared by weighted shingles;
#: fingerprints play no part.
LEAKS = r"""
with cut as (select doc_id as id, true as is_doc, text from documents union all select item_id, false, text from benchmark),
w as (select id, is_doc, list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[^\p{L}\p{N}]+'), lambda x: x <> '') as ws from cut),
g as (select id, is_doc, i as p, len(ws) - 4 as m, array_to_string(ws[i + 1:i + 5], ' ') as gram from w, unnest(range(greatest(0, len(ws) - 4))) u(i)),
doc as (select * from g where is_doc), item as (select * from g where not is_doc),
meet as (select doc.id, item.id as item_id, doc.p, doc.m as total, item.m from doc join item using (gram)),
much as (select id, item_id, m, total from meet group by all having 9 * count(distinct p) >= 4 * (least(m, total) + m)),
laid as (select distinct id, m, least(greatest(p + s, 0), greatest(total - m, 0)) as start from meet join much using (id, item_id, m, total), unnest(range(-m, 1)) u(s)),
win as (select laid.id, start, laid.m as size, gram, count(*) as c from laid join doc on doc.id = laid.id and doc.p >= start and doc.p < start + laid.m group by all),
total as (select id, start, size, sum(c) as n from win group by all),
own as (select id as item_id, m, gram, count(*) as c from item group by all),
met as (select win.id, start, size, item_id, sum(least(win.c, own.c)) as b from win join own on own.m = size and own.gram = win.gram group by all),
good as (select id, item_id, b / (n + size - b) as similarity from met join total using (id, start, size) where b / (n + size - b) >= 0.8),
found as (select id, string_agg(distinct cast(item_id as varchar), ',' order by cast(item_id as varchar)) as item_ids, max(similarity) as best_similarity from good group by 1)
select doc_id, found.id is not null as contaminated, coalesce(item_ids, '') as item_ids, coalesce(best_similarity, 0.0) as best_similarity
from documents left join found on found.id = doc_id"""
