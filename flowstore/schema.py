"""Fixed schemas and the configuration of a store."""

from __future__ import annotations

from dataclasses import dataclass

PACKET_COLUMNS = ("trace", "flow_id", "ts", "dir", "src_ip", "src_port", "dst_ip", "dst_port", "flags", "seq", "payload_len", "wire_len", "payload", "pkt_no")
TUPLE_FIELDS = ("src_ip", "dst_ip", "src_port", "dst_port")
FIN, SYN, RST, PSH, ACK = 1, 2, 4, 8, 16


@dataclass(frozen=True)
class StoreConfig:
    """Sizes of a store.  ``paper_scale`` holds the published ones; the defaults suit the small test tables, with the
    same 32 filter bits for each flow of a dump."""

    n_disks: int = 4
    wbuf_bytes: int = 8 << 10
    dump_bytes: int = 256 << 10
    bloom_bits: int = 1 << 12
    bloom_k: int = 7
    idle_timeout_us: int = 60_000_000

    @staticmethod
    def paper_scale(n_disks: int = 24) -> StoreConfig:
        return StoreConfig(n_disks, 512 << 10, 1 << 30, 1 << 20, 7)


CONFIG = StoreConfig()
