"""Plan-level helpers: materialisation, workloads, registered queries."""
