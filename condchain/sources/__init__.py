"""Tables in and out, and the experiment tasks."""
