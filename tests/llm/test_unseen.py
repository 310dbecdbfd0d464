"""Elements of a page whose content is not read."""

import pytest

from tradeoff_ranges.llm import html_blocks


@pytest.mark.parametrize("tag", ["<video-js>", "<select-box>", "<script-box>", "<svg viewBox='0 0 1 1'/>", "<math />", "<video src='a'>"])
def test_page_goes_on_after_unseen_element(tag):
    texts = " ".join(b.text for b in html_blocks.blocks(f"<p>before</p>{tag}<p>after</p>"))
    assert "before" in texts and "after" in texts


def test_unseen_elements_stay_unseen():
    html = "<p>a</p><svg><text>b</text></svg><video>c</video><script>d</script ><style>e</style><p>f</p><script>g"
    assert [b.text for b in html_blocks.blocks(html)] == ["a", "f"]


def test_formulas_and_objects_are_read():
    page = "<article><p>a <math><mi>x</mi><mo>=</mo><mn>2</mn></math> b</p><p>c <object data=u>old</object> d</p><object data=u><p>e</p><p>f</p></article>"
    assert [b.text for b in html_blocks.blocks(page)] == ["a x=2 b", "c old d", "e", "f"]
    assert [b.text for b in html_blocks.blocks("<p>a</p><math/><p>b</p><canvas><p>c</p>")] == ["a", "b", "c"]
