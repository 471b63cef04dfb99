"""Fixed schemas; nothing is inferred from data."""

NODE = "tree string, node_id long, parent_id long, name string, kind string, size long, mtime timestamp"
WORKER = "rank int, machine string, net_no long, group_no int, local_rank int, is_leader boolean, x int, y int, z int"
QUEUE = "worker int, qpos long, node_id long, kind string, size long"
VISIT = "node_id long, worker int, thread int, vtime double"
MESSAGE = "seq long, vtime double, src int, dst int, msg_kind string, units long, bytes long, local boolean, hops int, token_colour string"
SPLIT = "seq long, victim int, thief int, len_before long, kept long, given long"
RUN = (
    "algorithm string, split string, discipline string, p int, per_node int, threads int, seed int, leader string, peer string, termination string, nodes_visited long, bytes_visited long, stopped boolean, "
    "run_time double, messages long, message_bytes long, local_messages long, remote_messages long, units long, requests long, local_requests long, work_messages long, denials long, dispatches long, results long, "
    "token_messages long, load_messages long, fruitful long, fruitless long, longest_streak long, avoidable_remote long, splits long, given long, laps long, stop_delay double, peak_queue long, "
    "share_min double, share_max double, share_span double, t_callback double, t_stat double, t_list double, t_communication double, idle_time double, pool_wait double, transfer_cost double, fruitless_cost double, byte_imbalance double, collectives int, longest_chain long"
)
MATRIX = "src int, dst int, messages long, bytes long"
SHARE = "worker int, visits long, bytes long, share double"
EVENT = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
