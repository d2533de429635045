"""Entity statistics over streams, and linking of closed windows."""
