"""Plan helpers: materialisation, cartridges, pipelines, workloads."""
