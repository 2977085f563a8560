create view load as
  select n.node_id, n.cpu_cap, n.mem_cap, sum(r.cpu) as cpu, sum(r.mem) as mem
  from running r join nodes n on r.current_node = n.node_id group by n.node_id, n.cpu_cap, n.mem_cap;
-- soft
create view s02_min_spare_cpu as select min(cpu_cap - cpu) as value from load;
-- soft
create view s03_min_spare_mem as select min(mem_cap - mem) as value from load;
-- soft
create view s04_most_requested as select sum(floor(cpu * 100 / cpu_cap)) as value from load;
-- soft
create view s05_even_fractions as select -sum(abs(floor(cpu * 100 / cpu_cap) - floor(mem * 100 / mem_cap))) as value from load;
