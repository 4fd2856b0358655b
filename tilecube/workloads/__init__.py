"""The experiment workloads on the given tables; importing the modules registers them."""
