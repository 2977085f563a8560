-- hard
create view h05_capacity as
  select n.node_id, n.cpu_cap, n.mem_cap, n.task_cap, sum(r.cpu) as cpu, sum(r.mem) as mem, count(*) as n_tasks
  from running r join nodes n on r.current_node = n.node_id
  group by n.node_id, n.cpu_cap, n.mem_cap, n.task_cap
  check (cpu <= cpu_cap and mem <= mem_cap and n_tasks <= task_cap);
