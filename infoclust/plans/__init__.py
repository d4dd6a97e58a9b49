"""End-to-end plans: the three-phase method, its cost model, and the experiment workloads."""
