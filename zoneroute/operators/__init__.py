"""Network, zone, shortest-path, least-outside and bounded-detour operators."""
