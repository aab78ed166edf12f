"""Planning of layouts and probe strategies, and the experiment workloads."""
