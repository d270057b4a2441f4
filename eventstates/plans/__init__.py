"""State machines, the learning loop, and the experiment workloads."""
