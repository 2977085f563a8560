-- variable columns (node_id)
create table tasks (task_id bigint, priority bigint, part_id bigint, cpu bigint, mem bigint, node_id bigint);
create table nodes (node_id bigint, cpu_cap bigint, mem_cap bigint);
create table images (node_id bigint, part_id bigint, bytes bigint);
create view load as
  select n.node_id, n.cpu_cap, n.mem_cap, sum(t.cpu) as cpu, sum(t.mem) as mem
  from tasks t join nodes n on t.node_id = n.node_id group by n.node_id, n.cpu_cap, n.mem_cap;
-- hard
create view capacity as select * from load check (cpu <= cpu_cap and mem <= mem_cap);
-- soft
create view s02_min_spare_cpu as select min(cpu_cap - cpu) as value from load;
-- soft
create view s03_min_spare_mem as select min(mem_cap - mem) as value from load;
-- soft
create view s04_least_requested as
  select sum(floor((n.cpu_cap - t.cpu) * 100 / n.cpu_cap)) as value from tasks t join nodes n on t.node_id = n.node_id;
-- soft
create view s06_preferred_labels as
  select count(*) as value from tasks t join nodes n on t.node_id = n.node_id
  where (t.priority >= 4 and n.cpu_cap >= 350) or (t.priority <= 2 and n.cpu_cap < 350);
-- soft
create view s09_images as
  select sum(i.bytes) as value from tasks t join images i on t.node_id = i.node_id and t.part_id = i.part_id;
