-- hard
create view h15_service_domain as
  select r.group_id, count(distinct n.domain) as n_domains
  from running r join nodes n on r.current_node = n.node_id group by r.group_id
  check (n_domains <= 1);
