"""Query plans, the measures that compare them, and the experiment workloads."""
