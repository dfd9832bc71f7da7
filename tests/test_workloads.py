import inspect

from neardup.plans import workloads


def test_registered_settings_are_the_published_ones():
    default = lambda f, name: inspect.signature(f).parameters[name].default
    assert default(workloads.table1_errors, "steps") == (0.1, 0.2, 0.3, 0.5, 0.75, 1.0)
    assert default(workloads.w6_time_ratio, "steps") == tuple(k / 10 for k in range(1, 11))
    assert default(workloads.w9_rho_sweep, "rhos") == (1.0, 1.05, 1.1, 1.15, 1.2, 1.25, 1.3)
