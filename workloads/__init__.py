"""The experiment workloads, re-expressed on the given tables: run(name, spark, sf_dir) for one, run_all for every one."""

from workloads.experiments import WORKLOADS, run, run_all  # noqa: F401
